"""Language-model score of a document: the marginal likelihood over all its segmentations into vocabulary entries.

A word's lattice has an edge for every piece of an existing subword vocabulary that fits, one for the word as a whole if it was counted in training, and one
for the known word that is left when closing marks are taken off. The forward recursion sums all paths, for sorted words at once: common beginnings are nodes of one
trie and are summed once. Words too long or too improbable for linear space are summed in log space. No
piece is added to the vocabulary or removed; its scores (by rank) are starting weights, and expectation maximisation fits the pieces' probabilities
to all distinct training words in every step, where they lie; their tries are built once and kept. A character outside the vocabulary is spelled in bytes: a
fallback piece, whose probability is fitted too, then each byte with probability 1/256.

Counts and spelling are weighed by absolute discounting: a word counted c times has (c - D) / N as a whole, and the mass D * V / N thus freed is
spread over all spellings. As the words of one document are alike, what the document has said before is mixed in with a weight that rises with its
length. Pieces do not cross white space, so a document's likelihood is the product over its words and its end.

The base score is an add-one unigram over words. Counts of frequent words (HEAD at most) go to all tasks; the rest meet their documents in a
join on the word, and as they are rare no word is hot there. Stems meet their counts in the same way, so every known word has its edge at every size.

Defined cases: null counts as the empty text, which is the end alone; words are `[^\\x20\\x09-\\x0D]+` with A-Z in lower case; texts and words of any length
are scored whole; equal texts get equal scores; rows with equal ids are scored each for itself; an empty table gives no rows; with no training rows all
words are spelled with the starting weights; other columns are not read.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import batches_of, crc_of_id, slim, stage, whole_text

#: Most words whose counts are sent to all tasks.
HEAD = 1 << 18
#: Fitting steps, each over all distinct training words.
STEPS = 9
#: Taken off each count; largest weight of the document's own words; number of words at which that weight is half reached.
DISCOUNT, OWN_WEIGHT, OWN_HALF = 0.75, 0.3, 20.0
#: Words longer than this keep no edges, nor do words of smaller probability than this in linear space count by them: they are summed in log space.
LONGEST, LEAST = 256, 1e-290
#: Documents and bytes of text whose words are handled together.
PART, PART_BYTES = 512, 4 << 20
#: Words and bytes of words sorted together; of these neighbours, words and characters in one trie; tries that a worker is sent at once (about half a MB each).
FITTED, FITTED_BYTES = 1 << 16, 1 << 24
BLOCK, BLOCK_CHARS, BLOCKS_SENT = 4096, 1 << 20, 16
#: Words longer than this are handled one at a time.
LONG = 40
TOGETHER = 4096
SPACE = "▁"
BASE = 0x9E3779B97F4A7C15 | 1
MARKS = "".join(chr(c) for c in range(33, 127) if not chr(c).isalnum())


def stem_of(word: str) -> str:
    """The word without its closing marks; empty where it has none or is nothing else."""
    stem = word.rstrip(MARKS)
    return stem if len(stem) < len(word) else ""


@lru_cache(2)
def vocabulary(path: str) -> tuple[list[str], np.ndarray]:
    """Ordinary pieces of a sentencepiece model and starting weights from its scores: a piece of rank r weighs 1 / (r + 10)."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    kept = [i for i in range(m.get_piece_size()) if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i)) and m.id_to_piece(i)]
    score = np.array([max(m.get_score(i), -1e6) for i in kept])
    return [m.id_to_piece(i) for i in kept], 1.0 / (10.0 - score)


@lru_cache(2)
def backwards(pieces: tuple[str, ...]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pieces read from their last character on: a hash table of state << 21 | character (-1: free), the state that each leads to, and the piece that each state completes (-1: none)."""
    step: dict[int, int] = {}
    ends = [-1]
    for i, p in enumerate(pieces):
        s = 0
        for ch in reversed(p):
            key = s << 21 | ord(ch)
            if key not in step:
                step[key] = len(ends)
                ends.append(-1)
            s = step[key]
        ends[s] = i
    size = 1 << max(4, (4 * len(step)).bit_length())
    keys, to = np.full(size, -1, np.int64), np.zeros(size, np.int64)
    for (key, state), at in zip(step.items(), _slots(np.fromiter(step, np.int64, len(step)), size).tolist(), strict=True):
        while keys[at] >= 0:
            at = (at + 1) & (size - 1)
        keys[at], to[at] = key, state
    return keys, to, np.array(ends, np.int64)


def _slots(keys: np.ndarray, size: int) -> np.ndarray:
    return (keys.view(np.uint64) * np.uint64(BASE) >> np.uint64(65 - size.bit_length())).astype(np.int64)


def _follow(table: tuple[np.ndarray, np.ndarray, np.ndarray], state: np.ndarray, code: np.ndarray) -> np.ndarray:
    """The state behind each state and character, -1 where no piece goes on."""
    keys, to, _ = table
    key = state << 21 | code
    at = _slots(key, len(keys))
    out = np.full(len(key), -1, np.int64)
    left = np.arange(len(key))
    while len(left):
        got = keys[at]
        hit = got == key[left]
        out[left[hit]] = to[at[hit]]
        on = ~hit & (got >= 0)
        left, at = left[on], (at[on] + 1) & (len(keys) - 1)
    return out


def _sorted_places(x: np.ndarray) -> np.ndarray:
    """Places of x in its ascending order, equal values in theirs."""
    bits = len(x).bit_length()
    if not len(x) or int(x.max()) >= 1 << (63 - bits):
        return np.argsort(x, kind="stable")
    key = x.astype(np.int64) << bits | np.arange(len(x))
    key.sort()
    return key & ((1 << bits) - 1)


class Trie:
    """Spellings of many texts, each common beginning once. Nodes are numbered by depth, 0 is the root; edges lie in the order of the node they lead to.
    off: first node of each depth, and their number; many: edges into each node; src, piece: of each edge; by_src: edges in the order of the node they leave.
    The paths to a text's end sum to its probability. Going back from there the derivative of the sum of log probabilities is every edge's expected use."""

    FIELDS = {"off": np.int32, "many": np.int16, "src": np.int32, "piece": np.int32, "by_src": np.int32}

    def __init__(self, off, many, src, piece, by_src):
        self.off, self.many, self.src, self.piece, self.by_src = (np.asarray(x, np.int64) for x in (off, many, src, piece, by_src))
        self.first = np.concatenate([[0], np.cumsum(self.many)])
        self.dst = np.repeat(np.arange(len(self.many)), self.many)

    @classmethod
    def build(cls, pieces: list[str], texts: list[str]) -> tuple[Trie, np.ndarray]:
        """The trie of ascending texts and the node where each ends."""
        table = backwards(tuple(pieces))
        size = np.fromiter(map(len, texts), np.int64, len(texts))
        at = np.cumsum(size) - size
        flat = np.frombuffer("".join(texts).encode("utf-32-le"), "<u4").astype(np.int64)
        node = np.zeros(len(texts), np.int64)
        off, parents, codes = [0, 1], [np.zeros(1, np.int64)], [np.zeros(1, np.int64)]
        open_ = np.flatnonzero(size > 0)
        depth = 0
        while len(open_):
            c, up = flat[at[open_] + depth], node[open_]
            new = np.ones(len(open_), bool)
            new[1:] = (up[1:] != up[:-1]) | (c[1:] != c[:-1])
            node[open_] = off[-1] - 1 + np.cumsum(new)
            parents.append(up[new])
            codes.append(c[new])
            off.append(off[-1] + len(parents[-1]))
            depth += 1
            open_ = open_[size[open_] > depth]
        parent, code = np.concatenate(parents), np.concatenate(codes)
        here = np.arange(1, len(code))
        up, state = here, np.zeros(len(here), np.int64)
        found: list[tuple] = []
        while len(here):
            c = code[up]
            state, up = _follow(table, state, c), parent[up]
            piece = np.where(state >= 0, table[2][state], -1)
            if not found:  # one character: a piece or the fallback
                piece = np.where(piece < 0, len(pieces) + (c > 0x7F) + (c > 0x7FF) + (c > 0xFFFF), piece)
            hit = piece >= 0
            found.append((up[hit], here[hit], piece[hit]))
            on = (state >= 0) & (up > 0)
            here, up, state = here[on], up[on], state[on]
        src, dst, piece = (np.concatenate(x) for x in zip(*found, strict=True)) if found else np.zeros((3, 0), np.int64)
        order = _sorted_places(dst)
        src = src[order]
        return cls(off, np.bincount(dst, minlength=len(code)), src, piece[order], _sorted_places(src)), node

    @classmethod
    def of(cls, pieces: list[str], words: list[str], known: np.ndarray) -> tuple[Trie, np.ndarray, np.ndarray]:
        """The trie of ascending words, the node where each ends (-1: too long for linear space), and where its closing marks alone end if its stem is known (0: not). A word whose stem is known has the paths over pieces and the one over the stem, which goes on as its marks alone do."""
        short = np.fromiter((len(w) < LONGEST for w in words), bool, len(words))
        behind = {int(k): words[k][len(stem_of(words[k])) :] for k in np.flatnonzero(short & known)}
        marks = sorted(set(behind.values()))
        # marks are ASCII, so they come before all words, which begin with SPACE
        trie, node = cls.build(pieces, marks + [SPACE + words[k] for k in np.flatnonzero(short)])
        ends, after = np.full(len(words), -1, np.int64), np.zeros(len(words), np.int64)
        ends[short] = node[len(marks) :]
        if behind:
            where = dict(zip(marks, node.tolist(), strict=False))
            after[list(behind)] = [where[m] for m in behind.values()]
        return trie, ends, after

    def forward(self, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Sum over the paths to each node, over those that come by each edge, and each edge's probability."""
        w = weight[self.piece]
        like, flow = np.zeros(len(self.many)), np.empty(len(w))
        like[0] = 1.0
        off = self.off.tolist()
        for a, b in zip(off[1:-1], off[2:], strict=True):
            e = slice(self.first[a], self.first[b])
            np.multiply(like[self.src[e]], w[e], out=flow[e])
            like[a:b] = np.add.reduceat(flow[e], self.first[a:b] - self.first[a])
        return like, flow, w

    def use(self, flow: np.ndarray, w: np.ndarray, ends: np.ndarray, pull: np.ndarray, size: int) -> np.ndarray:
        """Expected use of each piece. pull: derivative of what is summed by the probability of the text that ends at each of ends."""
        back = np.bincount(ends, pull, len(self.many)).astype(np.float64)  # of nothing it counts in integers
        src, dst, w = self.src[self.by_src], self.dst[self.by_src], w[self.by_src]
        off = self.off.tolist()
        cut = np.searchsorted(src, self.off).tolist()
        for k in range(len(off) - 3, 0, -1):
            e = slice(cut[k], cut[k + 1])
            back[off[k] : off[k + 1]] += np.bincount(src[e] - off[k], back[dst[e]] * w[e], off[k + 1] - off[k])
        return np.bincount(self.piece, flow * back[self.dst], size)


class Lattice:
    """All spellings of words. logp: natural log probability of each piece, then of the fallback, then of beginning with a whole known word. stems: log share of each known word among words, by its text."""

    def __init__(self, pieces: list[str], logp: np.ndarray, stems: dict[bytes, float] | None = None):
        self.pieces, self.logp, self.stems = pieces, logp, stems or {}
        self.longest = max(map(len, pieces), default=1)
        self.power = np.array([pow(BASE, k, 1 << 64) for k in range(self.longest + 1)], np.uint64)
        self.tables = {}
        by_length: dict[int, list[int]] = {}
        for i, p in enumerate(pieces):
            by_length.setdefault(len(p), []).append(i)
        for n, ids in by_length.items():
            codes = np.array([[ord(c) for c in pieces[i]] for i in ids], np.uint64)
            h = np.zeros(len(ids), np.uint64)
            for k in range(n):
                h = h * np.uint64(BASE) + codes[:, k]
            order = np.argsort(h)
            self.tables[n] = (h[order], np.array(ids, np.int32)[order])

    def _edges(self, codes: np.ndarray) -> dict[int, np.ndarray]:
        """codes: (length, words). Piece number of each substring by its length and start, -1 where there is none."""
        length, words = codes.shape
        prefix = np.zeros((length + 1, words), np.uint64)
        for k in range(length):
            prefix[k + 1] = prefix[k] * np.uint64(BASE) + codes[k]
        found = {}
        for n, (keys, ids) in self.tables.items():
            if n > length:
                continue
            h = prefix[n:] - prefix[:-n] * self.power[n]
            at = np.searchsorted(keys, h)
            at[at == len(keys)] = 0
            found[n] = np.where(keys[at] == h, ids[at], np.int32(-1))
        return found

    def _weights(self, codes: np.ndarray, found: dict[int, np.ndarray]) -> dict[int, np.ndarray]:
        padded = np.append(self.logp[:-2], -np.inf)
        out = {n: padded[p] for n, p in found.items()}
        one = out.setdefault(1, np.full(codes.shape, -np.inf))
        c = codes.astype(np.int64)
        bytes_ = 1 + (c > 0x7F) + (c > 0x7FF) + (c > 0xFFFF)
        out[1] = np.where(one == -np.inf, self.logp[-2] - bytes_ * np.log(256.0), one)
        return out

    def _stems(self, words: list[str], shares: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Where the known word ends that each word begins with before its closing marks (0: none), and its log probability. shares: log share of each word's stem (-inf: not known), by default looked up."""
        at, like = np.zeros(len(words), np.int64), np.full(len(words), -np.inf)
        for k, word in enumerate(words):
            if stem := stem_of(word):
                share = self.stems.get(stem.encode(), -np.inf) if shares is None else shares[k]
                if share > -np.inf:
                    at[k], like[k] = len(stem) + 1, share + self.logp[-1]
        return at, like

    @staticmethod
    def _forward(w: dict[int, np.ndarray], length: int, words: int, stem_at: np.ndarray, stem_like: np.ndarray) -> np.ndarray:
        a = np.full((length + 1, words), -np.inf)
        a[0] = 0.0
        for j in range(1, length + 1):
            into = [a[j - n] + e[j - n] for n, e in w.items() if n <= j]
            if (here := stem_at == j).any():
                into.append(np.where(here, stem_like, -np.inf))
            into = np.stack(into)
            top = into.max(0)
            a[j] = top + np.log(np.exp(into - top).sum(0))
        return a

    @staticmethod
    def _backward(w: dict[int, np.ndarray], length: int, words: int) -> np.ndarray:
        b = np.full((length + 1, words), -np.inf)
        b[length] = 0.0
        for i in range(length - 1, -1, -1):
            out = np.stack([b[i + n] + e[i] for n, e in w.items() if i + n <= length])
            top = out.max(0)
            b[i] = top + np.log(np.exp(out - top).sum(0))
        return b

    @staticmethod
    def _grouped(words: list[str], head: str = SPACE):
        """(positions, codes) of words of one length, a bounded number at a time."""
        by_length: dict[int, list[int]] = {}
        for k, word in enumerate(words):
            by_length.setdefault(len(head) + len(word), []).append(k)
        for n, at in by_length.items():
            step = TOGETHER if n <= LONG else 64 if n < 4096 else 1
            for k in range(0, len(at), step):
                part = at[k : k + step]
                flat = np.frombuffer("".join([head + words[i] for i in part]).encode("utf-32-le"), "<u4")
                yield part, np.ascontiguousarray(flat.reshape(len(part), n).T.astype(np.uint64))

    def log_likelihood(self, words: list[str], shares: np.ndarray | None = None) -> np.ndarray:
        """Natural log of each word's marginal probability."""
        out = np.empty(len(words))
        weight = self.weights()
        order = sorted(range(len(words)), key=words.__getitem__)
        for k in range(0, len(order), BLOCK):
            at = order[k : k + BLOCK]
            part = [words[i] for i in at]
            if shares is None:
                share = np.array([self.stems.get(stem.encode(), -np.inf) if (stem := stem_of(w)) else -np.inf for w in part])
            else:
                share = np.where([bool(stem_of(w)) for w in part], shares[at], -np.inf)
            trie, ends, marks = Trie.of(self.pieces, part, share > -np.inf)
            like = trie.forward(weight)[0]
            total = np.where(ends >= 0, like[ends] + np.exp(share + self.logp[-1]) * like[marks], 0.0)
            out[at] = np.log(np.maximum(total, LEAST))
            if len(rest := np.flatnonzero(~(total > LEAST))):
                far = np.array(at)[rest]
                out[far] = self._in_log_space([words[i] for i in far], None if shares is None else shares[far])
        return out

    def weights(self) -> np.ndarray:
        """Probability of each piece, then of the fallback for a character of 1 to 4 bytes."""
        return np.concatenate([np.exp(self.logp[:-2]), np.exp(self.logp[-2]) * 256.0 ** -np.arange(1, 5)])

    def _in_log_space(self, words: list[str], shares: np.ndarray | None) -> np.ndarray:
        out = np.empty(len(words))
        for part, codes in self._grouped(words):
            w = self._weights(codes, self._edges(codes))
            out[part] = self._forward(w, *codes.shape, *self._stems([words[k] for k in part], None if shares is None else shares[part]))[-1]
        return out

    def after_stem(self, marks: list[str]) -> np.ndarray:
        """Natural log of the marginal probability of closing marks behind a known word, without the share of that word. A word's probability is that of its pieces and share * exp(this)."""
        out = np.empty(len(marks))
        for part, codes in self._grouped(marks, ""):
            none = np.zeros(len(part), np.int64), np.full(len(part), -np.inf)
            out[part] = self._forward(self._weights(codes, self._edges(codes)), *codes.shape, *none)[-1] + self.logp[-1]
        return out

    def expected(self, words: list[str], shares: np.ndarray | None = None) -> np.ndarray:
        """Expected use of each piece, of the fallback and of known beginnings over the words, each taken once."""
        size = len(self.pieces)
        use = np.zeros(size + 2)
        for part, codes in self._grouped(words):
            length, m = codes.shape
            found = self._edges(codes)
            w = self._weights(codes, found)
            stem_at, stem_like = self._stems([words[k] for k in part], None if shares is None else shares[part])
            a, b = self._forward(w, length, m, stem_at, stem_like), self._backward(w, length, m)
            for n, e in w.items():
                post = np.exp(a[: length + 1 - n] + e + b[n:] - a[-1])
                piece = found.get(n)
                piece = np.full(e.shape, -1, np.int32) if piece is None else piece
                use[:-1] += np.bincount(np.where(piece < 0, size, piece).ravel(), post.ravel(), size + 1)
            use[-1] += np.exp(stem_like + b[stem_at, np.arange(m)] - a[-1]).sum()
        return use

    def expected_by_trie(self, trie: Trie, ends: np.ndarray, marks: np.ndarray, share: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same as expected, over the words of a trie. share: share of each word's stem among words, 0: not known. Also the words that are too long or too improbable for linear space, which are not in the sum."""
        size = len(self.pieces)
        like, flow, w = trie.forward(self.weights())
        stem = share * np.exp(self.logp[-1]) * (marks > 0)
        total = np.where(ends >= 0, like[ends] + stem * like[marks], 0.0)
        fine = total > LEAST
        pull = np.where(fine, 1 / np.where(fine, total, 1.0), 0.0)
        stem *= pull
        use = trie.use(flow, w, np.concatenate([ends[fine], marks[fine]]), np.concatenate([pull[fine], stem[fine]]), size + 4)
        return np.concatenate([use[:size], [use[size:].sum(), (stem * like[marks]).sum()]]), np.flatnonzero(~fine)

    def refitted(self, use: np.ndarray) -> Lattice:
        """Probabilities from expected use; every piece keeps a little."""
        kept = use + 0.01
        return Lattice(self.pieces, np.round(np.log(kept / kept.sum()), 9), self.stems)


def start(path: str, stems: dict[bytes, float] | None = None) -> Lattice:
    pieces, weight = vocabulary(path)
    use = np.concatenate([weight, [weight.min(), 0.1 * weight.sum()]])
    return Lattice(pieces, np.log(use / use.sum()), stems)


def parts_of(batch: pa.RecordBatch, column: int, rows: int):
    """Slices of a batch of at most so many rows, and of at most PART_BYTES of text unless one row has more."""
    size = np.cumsum(pc.binary_length(batch.column(column)).to_numpy(zero_copy_only=False).astype(np.int64))
    at = 0
    while at < batch.num_rows:
        before = size[at - 1] if at else 0
        upto = min(at + rows, max(at + 1, int(np.searchsorted(size, before + PART_BYTES, "right"))))
        yield batch.slice(at, upto - at)
        at = upto


def words_of(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Words of all texts in their order, and the text that each is from."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(texts))
    flat = lists.flatten()
    owner = np.repeat(np.arange(len(texts)), pc.list_value_length(lists).to_numpy(zero_copy_only=False))
    some = pc.greater(pc.binary_length(flat), 0)  # white space at either end leaves an empty word
    return flat.filter(some), owner[some.to_numpy(zero_copy_only=False)]


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, c) over docs' text column."""

    def run(batches):
        held: list[pa.Table] = []

        def merged():
            together = pa.concat_tables(held).group_by("word", use_threads=False).aggregate([("c", "sum")])
            return pa.table({"word": together["word"], "c": together["c_sum"]})

        for batch in batches:
            for part in parts_of(batch, 0, batch.num_rows):
                found = words_of(part.column(0))[0].value_counts()
                held.append(pa.table({"word": found.field(0), "c": found.field(1)}))
                if sum(t.num_rows for t in held) > 1_000_000:
                    held[:] = [merged()]
                    if held[0].num_rows > 400_000:
                        yield from held.pop().to_batches()
        if held:
            yield from merged().to_batches()

    return docs.select("text").mapInArrow(slim(run), "word string, c bigint").groupBy("word").agg(F.sum("c").alias("c"))


def with_stems(counts: DataFrame) -> DataFrame:
    """counts with stem_c: the count of the word that is left without closing marks, null where there is none. One equi-join over distinct words; words without a stem stay out of it."""
    stem = F.rtrim("word", F.lit(MARKS))
    marked = (stem != "") & (stem != F.col("word"))
    known = counts.select(F.col("word").alias("stem"), F.col("c").alias("stem_c"))
    found = counts.where(marked).withColumn("stem", stem).join(known, "stem", "left").select("word", "c", "stem_c")
    return found.unionAll(counts.where(~marked).select("word", "c", F.lit(None).cast("bigint").alias("stem_c")))


def log_shares(stem_count, words: int) -> np.ndarray:
    """Log share among words of stems by their counts; not known (0) is -inf."""
    n = np.asarray(stem_count, np.float64)
    return np.where(n > 0, np.log(np.maximum(n, 1) / max(1, words)), -np.inf)


def tries(counts: DataFrame, path: str) -> DataFrame:
    """Lattices of the distinct words of counts, which are the same in every fitting step: a row for each BLOCK of neighbours among up to FITTED sorted words."""
    fields = {"stem_c": np.int64, "ends": np.int32, "marks": np.int32, **Trie.FIELDS}

    def run(batches):
        pieces = vocabulary(path)[0]
        held: list = []

        def rows():
            all_ = pa.Table.from_batches(held).combine_chunks()
            all_ = all_.take(pc.sort_indices(all_.column(0)))
            words, stem_c = all_.column(0).to_pylist(), all_.column(1).fill_null(0).to_numpy()
            at = 0
            while at < len(words):
                upto = chars = 0
                while at + upto < len(words) and upto < BLOCK and chars < BLOCK_CHARS:
                    chars += len(words[at + upto])
                    upto += 1
                part, stem = words[at : at + upto], stem_c[at : at + upto]
                trie, ends, marks = Trie.of(pieces, part, stem > 0)
                values = {"stem_c": stem, "ends": ends, "marks": marks, **{f: getattr(trie, f) for f in Trie.FIELDS}}
                cols = [pa.array([" ".join(part)]), *(pa.array([values[f].astype(t).tobytes()], pa.binary()) for f, t in fields.items())]
                yield pa.RecordBatch.from_arrays(cols, names=["words", *fields])
                at += upto

        for batch in batches:
            for k in range(0, batch.num_rows, 2048):
                held.append(batch.slice(k, 2048))
                if sum(b.num_rows for b in held) >= FITTED or sum(b.nbytes for b in held) >= FITTED_BYTES:
                    yield from rows()
                    held.clear()
        if held:
            yield from rows()

    return counts.select("word", "stem_c").mapInArrow(slim(run), ", ".join(["words string", *(f"{f} binary" for f in fields)]))


def fit(lattices: DataFrame, kinds: int, words: int, stems, path: str, steps: int = STEPS) -> Lattice:
    """Spelling lattice fitted to the distinct words of lattices, as tries gives them. words: how many in all. stems: broadcast log shares of frequent words."""
    spark = lattices.sparkSession
    now = start(path, stems.value)
    for _ in range(steps if kinds else 0):
        sent = spark.sparkContext.broadcast(now.logp)  # as long as the vocabulary

        def run(batches, sent=sent):
            lattice = Lattice(vocabulary(path)[0], sent.value)
            use = np.zeros(len(sent.value))
            for batch in batches:
                for k in range(batch.num_rows):
                    row = {f: np.frombuffer(batch.column(f)[k].as_buffer(), t) for f, t in Trie.FIELDS.items()}
                    ends, marks = (np.frombuffer(batch.column(f)[k].as_buffer(), np.int32) for f in ("ends", "marks"))
                    stem_c = np.frombuffer(batch.column("stem_c")[k].as_buffer(), np.int64)
                    part, rest = lattice.expected_by_trie(Trie(**row), ends, marks, stem_c / max(1, words))
                    use += part
                    if len(rest):
                        texts = batch.column("words")[k].as_py().split(" ")
                        use += lattice.expected([texts[i] for i in rest], log_shares(stem_c[rest], words))
            at = np.flatnonzero(use)
            yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(use[at])], names=["piece", "use"])

        use = np.zeros(len(now.logp))
        with batches_of(spark, BLOCKS_SENT):
            parts = lattices.mapInArrow(slim(run), "piece int, use double").groupBy("piece").agg(F.sum("use").alias("use")).collect()  # one row per piece
        for r in parts:
            use[r.piece] = r.use
        now = now.refitted(use)
    return now


def _ranks(ids: np.ndarray) -> np.ndarray:
    """How often each element occurred before its place."""
    order = _sorted_places(ids)
    s = ids[order]
    first = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]])) if len(s) else np.empty(0, np.int64)
    run = np.diff(np.append(first, len(s)))
    out = np.empty(len(ids), np.int64)
    out[order] = np.arange(len(s)) - np.repeat(first, run)
    return out


def own_weight(places: np.ndarray) -> np.ndarray:
    return OWN_WEIGHT * places / (places + OWN_HALF)


def score(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", learn=None) -> DataFrame:
    """Per row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score. learn: condition on rows that are learned from; by default crc32 of the id modulo 7 is not 2."""
    spark = docs.sparkSession
    ident = docs.schema[id_col].dataType.simpleString()
    learn = F.pmod(crc_of_id(id_col), F.lit(7)) != 2 if learn is None else learn
    rows = docs.select(F.col(id_col).alias("doc_id"), whole_text(text_col).alias("text"), (~learn).alias("held_out"))
    train = rows.where(~F.col("held_out"))
    counts = stage(with_stems(stage(word_counts(train), "lm-counts")), "lm-stems")
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    ends = train.count()
    tokens, kinds = total.n + ends, total.v + (ends > 0)
    # the smallest count of which at most HEAD words have as many or more
    cut, upto = 1 << 62, 0
    for r in counts.groupBy("c").agg(F.count("*").alias("k")).orderBy(F.desc("c")).collect():  # distinct counts: about the root of the tokens
        upto += r.k
        if upto > HEAD:
            break
        cut = r.c
    frequent = sorted(((r.word.encode(), r.c, r.stem_c or 0) for r in counts.where(F.col("c") >= cut).collect()), key=lambda x: (-x[1], x[0]))  # HEAD rows at most
    head_count = np.array([c for _, c, _ in frequent], np.int64)
    stems = spark.sparkContext.broadcast(dict(zip([w for w, _, _ in frequent], np.log(head_count / max(1, total.n)).tolist(), strict=True)))
    lattice = fit(stage(tries(counts, path), "lm-tries", group_bytes=1 << 24), total.v, total.n, stems, path)
    room = float(tokens + kinds + 1)
    all_words = float(max(1, tokens))
    back = DISCOUNT * total.v / all_words if total.v else 0.99
    end_like = ends / all_words if ends else 0.01
    end_base = float(np.log10((ends + 1) / room))
    whole = np.maximum(head_count - DISCOUNT, 0) / all_words
    head_like = whole + back * np.exp(lattice.log_likelihood([w.decode() for w, _, _ in frequent], log_shares([c for _, _, c in frequent], total.n)))
    more = len(frequent) < total.v  # words whose counts no task has
    sent = spark.sparkContext.broadcast((lattice.logp, np.log10((head_count + 1) / room), head_like))

    def run(batches):
        logp, base, like = sent.value
        lattice = Lattice(vocabulary(path)[0], logp, stems.value)
        place = {w: k for k, w in enumerate(stems.value)}
        young: dict[bytes, float] = {}
        ending: dict[str, float] = {}
        for batch in batches:
            for part in parts_of(batch, 1, PART):
                docs_ = part.num_rows
                flat, doc = words_of(part.column(1))
                coded = flat.dictionary_encode()
                code = coded.indices.to_numpy().astype(np.int64)
                kinds = coded.dictionary.cast(pa.binary()).to_pylist()
                known_as = np.fromiter(map(place.get, kinds, repeat(-1)), np.int64, len(kinds))
                odd = np.flatnonzero(known_as < 0)  # kinds that are not frequent
                strange = [kinds[k] for k in odd]
                fresh = [w for w in strange if w not in young]
                if len(young) + len(fresh) > 300_000:
                    young, fresh = {}, strange
                young.update(zip(fresh, lattice.log_likelihood([w.decode() for w in fresh]).tolist(), strict=True))
                # words whose stem is not frequent: whether it is known shows in a join
                open_stem = {w: stem for w in strange if (stem := stem_of(w.decode())) and stem.encode() not in place} if more else {}
                marks = {w: w.decode()[len(stem) :] for w, stem in open_stem.items()}
                if new := sorted(set(marks.values()) - ending.keys()):
                    if len(ending) + len(new) > 100_000:
                        ending, new = {}, sorted(set(marks.values()))
                    ending.update(zip(new, lattice.after_stem(new).tolist(), strict=True))
                n = np.bincount(doc, minlength=docs_)
                at = (np.arange(len(doc)) - (np.cumsum(n) - n)[doc]).astype(np.float64)
                own = own_weight(at)
                said = own * _ranks(doc * len(kinds) + code) / np.maximum(at, 1)
                ids = known_as[code]
                hit = ids >= 0
                k = ids[hit]
                known = np.bincount(doc[hit], minlength=docs_)
                b = np.bincount(doc[hit], base[k], docs_).astype(np.float64)  # of nothing it counts in integers
                s = np.bincount(doc[hit], np.log10((1 - own[hit]) * like[k] + said[hit]), docs_) + np.log10((1 - own_weight(n.astype(np.float64))) * end_like)
                spelled, after, is_open = np.zeros(len(kinds)), np.zeros(len(kinds)), np.zeros(len(kinds), bool)
                spelled[odd] = [young[w] for w in strange]
                is_open[odd] = [w in open_stem for w in strange]
                after[is_open] = [ending[marks[w]] for w in strange if w in open_stem]
                stem = pa.array([open_stem.get(w) for w in kinds] if open_stem else [None] * len(kinds), pa.string())
                cols = [part.column(0), part.column(2), pa.array(n), pa.array(known), pa.array(b, pa.float64()), pa.array(s, pa.float64())]
                for mine in (np.flatnonzero(~hit & ~is_open[code]), np.flatnonzero(is_open[code])):
                    c = code[mine]
                    values = [coded.dictionary.take(pa.array(c)), pa.array(spelled[c]), pa.array(own[mine]), pa.array(said[mine])]
                    if len(cols) > 6:
                        values += [stem.take(pa.array(c)), pa.array(after[c])]
                    off = pa.array(np.concatenate([[0], np.cumsum(np.bincount(doc[mine], minlength=docs_))]).astype(np.int32))
                    cols += [pa.ListArray.from_arrays(off, x) for x in values]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "held_out", "n", "known", "base", "like", *plain, *pending])

    plain = ["word", "spelled", "own", "said"]
    pending = ["word2", "spelled2", "own2", "said2", "stem", "after"]
    lists = ", ".join(f"{c} array<{'string' if c in ('word', 'word2', 'stem') else 'double'}>" for c in plain + pending)
    schema = f"doc_id {ident}, held_out boolean, n bigint, known bigint, base double, like double, {lists}"
    done = stage(rows.select("doc_id", "text", "held_out").mapInArrow(slim(run), schema).withColumn("row", F.monotonically_increasing_id()), "lm-documents")
    rare = done.select("row", F.inline(F.arrays_zip(*plain))).withColumn("p", F.exp("spelled"))
    tail = counts.where(F.col("c") < cut).select("word", "c")
    if more:
        # the path over a known stem, which only that join can give, is added to the paths over pieces
        part = done.select("row", F.inline(F.arrays_zip(*pending))).toDF("row", *plain, "stem", "after")
        part = part.join(tail.select(F.col("word").alias("stem"), F.col("c").alias("stem_c")), "stem", "left")
        p = F.exp("spelled") + F.coalesce("stem_c", F.lit(0)) / float(max(1, total.n)) * F.exp("after")
        rare = rare.unionByName(part.select("row", *plain, p.alias("p")))
    c = F.coalesce("c", F.lit(0))
    like = F.log10((1 - F.col("own")) * (F.greatest(c - DISCOUNT, F.lit(0.0)) / all_words + back * F.col("p")) + F.col("said"))
    met = rare.join(tail, "word", "left").groupBy("row").agg(F.sum((c > 0).cast("bigint")).alias("more"), F.sum(F.log10((c + 1) / F.lit(room))).alias("more_base"), F.sum(like).alias("more_like"))
    full = done.drop(*plain, *pending).join(met, "row", "left")
    nothing = F.lit(0.0)
    return full.select(
        "doc_id",
        "held_out",
        (F.col("n") + 1).alias("n_tokens"),
        (F.col("known") + F.coalesce("more", F.lit(0)) + F.lit(int(ends > 0))).alias("n_known"),
        F.lit(int(tokens)).cast("bigint").alias("train_tokens"),
        (F.col("base") + F.coalesce("more_base", nothing) + end_base).alias("base_score"),
        (F.col("like") + F.coalesce("more_like", nothing)).alias("score"),
    )
