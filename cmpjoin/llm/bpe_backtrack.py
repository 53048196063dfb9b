"""Exact byte-pair encoding by backtracking, and decoding by an offset table.

A word is cut by taking, at each position, the longest vocabulary entry that an Aho-Corasick automaton found there,
as long as merging would leave it apart from the entry before it (the pair-compatibility table). A dead end is marked
and the last entry is replaced by its next shorter one, so each position is left at most once per entry that starts
there. The result equals rank-ordered merging.

Defined cases: null text counts as empty; an empty text has no ids and decodes to the empty text; repeated rows give
repeated results; only the named id and text columns are read, so other columns cannot clash.
"""

from __future__ import annotations

import hashlib
import json
import unicodedata
from functools import lru_cache
from itertools import chain

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .shared import slim, whole_text

#: Words whose ids a worker keeps in each of two generations: when the young one is full it becomes the old one, and what was old and not used again goes.
CACHE_WORDS = 250_000
NEVER = 1 << 60


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte value used by byte-level vocabularies: printable bytes stand for themselves, the others follow from code point 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    own = {b: chr(b) for b in plain}
    spare = 256
    for b in range(256):
        if b not in own:
            own[b] = chr(spare)
            spare += 1
    return [own[b] for b in range(256)]


class PairTable:
    """Which two entries may stand side by side in an encoding. Spines are the entries that touch the border while an entry is built by merges."""

    def __init__(self, parts: dict[int, tuple[int, int]], rank_of_pair: dict[tuple[int, int], int], entry_rank: dict[int, int]):
        self.parts, self.rank_of_pair, self.entry_rank = parts, rank_of_pair, entry_rank
        self.right, self.left = {}, {}
        self.known: dict[tuple[int, int], bool] = {}

    def spine(self, entry: int, side: int) -> list[tuple[int, int]]:
        """(entry, rank at which it is merged into a larger one) from the border byte up to the entry itself."""
        memo = self.right if side else self.left
        if entry not in memo:
            path, ends, now = [], NEVER, entry
            while True:
                path.append((now, ends))
                if now not in self.parts:
                    break
                ends, now = self.entry_rank[now], self.parts[now][side]
            memo[entry] = path[::-1]
        return memo[entry]

    def apart(self, a: int, b: int, last: bool = True) -> bool:
        """True if merging never joins across the border between a and b. last: whether the pair (a, b) itself counts."""
        up, down = self.spine(a, 1), self.spine(b, 0)
        i = j = 0
        while True:
            (x, x_ends), (y, y_ends) = up[i], down[j]
            top = x_ends == NEVER and y_ends == NEVER
            if top and not last:
                return True
            joined = self.rank_of_pair.get((x, y), NEVER)
            if joined < NEVER and joined < x_ends and joined <= y_ends:
                return False
            if top:
                return True
            if x_ends <= y_ends:
                i += 1
            else:
                j += 1

    def __call__(self, a: int, b: int) -> bool:
        key = (a, b)
        if (got := self.known.get(key)) is None:
            if len(self.known) > 1_000_000:
                self.known.clear()
            got = self.known[key] = self.apart(a, b)
        return got


class BacktrackingBPE:
    """Encoder for one tokenizers JSON file of kind BPE with word ends and byte-level symbols."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = dict(model["vocab"])
        self.word_end = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.alphabet = byte_alphabet()
        kinds = [n["type"] for n in (spec["normalizer"] or {}).get("normalizers", [])]
        self.nfc, self.lower = "NFC" in kinds, "Lowercase" in kinds
        split = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(split["pattern"]["Regex"]).findall
        self.cut = regex.compile("(" + "|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        parts, rank_of_pair, entry_rank = {}, {}, {}
        for rank, (a, b) in enumerate(merges):
            whole = self.vocab[a + b]
            pair = (self.vocab[a], self.vocab[b])
            rank_of_pair.setdefault(pair, rank)
            if whole not in parts:
                parts[whole], entry_rank[whole] = pair, rank
        self.pairs = PairTable(parts, rank_of_pair, entry_rank)
        self.automaton = ahocorasick.Automaton()
        self.length, self.whole = {}, {}
        for text, ident in self.vocab.items():
            key = self._key(text)
            if len(key) == 1 or ident in parts and self._reachable(ident):
                self.length[ident] = len(key)
                self.whole[key] = ident
                self.automaton.add_word(key, (ident, len(key)))
        self.automaton.make_automaton()
        self.young: dict[str, tuple[int, ...]] = {}
        self.old: dict[str, tuple[int, ...]] = {}
        self.decoder = OffsetTable(self.vocab | self.special)

    def _key(self, entry: str) -> str:
        """One character per symbol; a symbol that ends a word gets a character of its own."""
        if self.word_end and entry.endswith(self.word_end) and len(entry) > len(self.word_end):
            body = entry[: -len(self.word_end)]
            return body[:-1] + chr(ord(body[-1]) + 0x10000)
        return entry

    @lru_cache(None)  # noqa: B019  one encoder per worker
    def _reachable(self, entry: int) -> bool:
        if entry not in self.pairs.parts:
            return True
        a, b = self.pairs.parts[entry]
        return self._reachable(a) and self._reachable(b) and self.pairs.apart(a, b, last=False)

    def encode_word(self, word: str) -> tuple[int, ...]:
        symbols = word if word.isascii() and word.isalnum() else "".join([self.alphabet[b] for b in word.encode()])
        if self.word_end:
            symbols = symbols[:-1] + chr(ord(symbols[-1]) + 0x10000)
        if (whole := self.whole.get(symbols)) is not None:
            return (whole,)
        size = len(symbols)
        starts: list[list[int]] = [[] for _ in range(size)]
        for end, (ident, n) in self.automaton.iter(symbols):
            starts[end - n + 1].append(ident)  # shorter first
        out: list[int] = []
        tried: list[int] = []
        dead = bytearray(size + 1)
        at, k = 0, len(starts[0]) - 1
        while at < size:
            while k >= 0:
                ident = starts[at][k]
                after = at + self.length[ident]
                if not dead[after] and (not out or self.pairs(out[-1], ident)):
                    break
                k -= 1
            if k >= 0:
                out.append(ident)
                tried.append(k)
                at = after
                k = len(starts[at]) - 1 if at < size else -1
            else:
                if not out:
                    raise ValueError(f"no encoding of {word[:80]!r}")
                dead[at] = 1
                at -= self.length[out.pop()]
                k = tried.pop() - 1
        return tuple(out)

    def normal(self, text: str) -> str:
        if self.nfc and not text.isascii():
            text = unicodedata.normalize("NFC", text)
        if self.lower:
            text = text.lower() if text.isascii() else text.replace("Σ", "σ").lower()  # character by character: no final sigma
        return text

    def pieces(self, text: str) -> list[tuple[int, ...]]:
        """Ids of each word and special token of the text."""
        out, young = [], self.young
        for k, part in enumerate(self.cut.split(text) if self.cut and "<" in text else [text]):
            if k % 2:
                out.append((self.special[part],))
                continue
            for word in self.words(self.normal(part)):
                if (ids := young.get(word)) is None:
                    ids = self.old.get(word) or self.encode_word(word)
                    if len(word) <= 64:
                        if len(young) >= CACHE_WORDS:
                            self.old, self.young = young, {}
                            young = self.young
                        young[word] = ids
                out.append(ids)
        return out

    def forget(self) -> None:
        """Empty what only saves time: words and pairs seen so far."""
        self.young, self.old = {}, {}
        self.pairs.known.clear()

    def encode(self, text: str) -> np.ndarray:
        return np.fromiter(chain.from_iterable(self.pieces(text)), np.int32)


class OffsetTable:
    """All entries end to end in one byte string, each followed by a space, and where each begins; decoding gathers slices of it."""

    def __init__(self, vocab: dict[str, int]):
        entries = [b""] * (max(vocab.values(), default=-1) + 1)
        for text, ident in vocab.items():
            entries[ident] = text.encode() + b" "
        self.size = np.array([len(e) for e in entries], np.int64)
        self.start = np.cumsum(self.size) - self.size
        self.blob = np.frombuffer(b"".join(entries), np.uint8)

    def decode(self, ids: np.ndarray) -> bytes:
        """The entries joined by one space, as the vocabulary has no decoder of its own."""
        if not len(ids):
            return b""
        size = self.size[ids]
        ends = np.cumsum(size)
        where = np.arange(ends[-1]) + np.repeat(self.start[ids] - (ends - size), size)
        return self.blob[where].tobytes()[:-1]


@lru_cache(2)
def encoder(path: str) -> BacktrackingBPE:
    return BacktrackingBPE(path)


def _decimal(ids: np.ndarray, memo: list[str]) -> bytes:
    return " ".join([memo[i] for i in ids.tolist()]).encode()


def encode_decode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """Per row: id, n_tokens, ids (only with keep_ids), sha256 of the ids and of the decoded text. One pass, no shuffle."""
    ident = docs.schema[id_col].dataType
    rows = docs.select(docs[id_col].alias("doc_id"), whole_text(text_col).alias("text"))

    def run(batches):
        bpe = encoder(path)
        memo = [str(i) for i in range(len(bpe.decoder.size))]
        for batch in batches:
            n, ids_out, ids_sha, text_sha = [], [], [], []
            for text in batch.column(1):
                ids = bpe.encode(text.as_py())
                n.append(len(ids))
                if keep_ids:
                    ids_out.append(ids)
                ids_sha.append(hashlib.sha256(_decimal(ids, memo)).hexdigest())
                text_sha.append(hashlib.sha256(bpe.decoder.decode(ids)).hexdigest())
            cols = [batch.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if keep_ids:
                cols.append(pa.array(ids_out, pa.list_(pa.int32())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(cols, names=names)

    schema = f"doc_id {ident.simpleString()}, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if keep_ids else "")
    return rows.mapInArrow(slim(run, lambda: encoder(path).forget()), schema)
