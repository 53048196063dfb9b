"""N-gram Jaccard join by parity sketches.

Texts become sets of hashed word shingles. For sets a, b the similarity |a&b| / |a|b| is at least num/den just if their symmetric difference is at most
(|a| + |b|) * (den - num) / (den + num). Two facts turn this into equi-joins:

* XOR of token hashes is a parity sketch: parts on which two sets agree have equal sketches, and the Hamming distance of two bit sketches never
  exceeds the symmetric difference of the sets.
* Pigeonhole, per size band: cut the hash space into more parts than two linked sets of the band can differ in. Put all part sketches into one order that is
  the same for every set: rarest first, then those of most elements, then by value. Of the first part, in that order, on which two linked sets agree, each set has at most d
  parts before it, d being the largest symmetric difference that a set of this size has with a linked one. So each set keeps its first d + 1 parts, and two
  linked sets still share one. Sketches that many sets have, be it by chance or by a common passage, are the ones left out. How common a sketch is comes from
  counts over all rows in a fixed number of cells.

A set is entered in its own band, and in the next one if a larger linked set could lie there. Texts go by an id that is 64 bits of their MD5 (the other 64 where two texts
share it), so equal texts fold wherever they meet, and no text is ever shuffled. Kept parts are shuffled once, to where all sets of a part sketch meet in the order of ids; the rows of a sketch that is far more
common than others are dealt over several slices, each with a smallest member of its own, and those are joined again by the sketch. Only rows of sketches that several sets have are written.

Within the group of one part sketch, each member is first compared with the smallest member only; links found so are contracted, and where many pairs of a group are still in different
components, another member is compared with the rest, and so on while this helps. Only members of one group that are then still in different
components are compared with each other. So a group of near copies costs a few comparisons for each member, and no link between different components is lost.
Every pair that becomes a link has been verified on the whole hash sets.

Hashes have 64 bits; two different shingles in a pair of sets having equal hashes is the only possible error (odds below 1e-12 for a pair of sets of a thousand).

Defined cases: null counts as the empty text; a text without words is its own component and has no links, as is any text with none alike; rows are linked by their texts, whatever
their ids: rows with equal or null ids get the result of their own text, and a component's id is its smallest id that is not null (null if there is none); an empty table gives no rows; other
columns are not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .shared import BATCH, release, slim, stage, whole_text
from .shingles import shingle_sets

WORDS = 5
NUM, DEN = 4, 5
#: Bits of the sketches that bound the symmetric difference before sets are compared: the short one sorts out most pairs, the long one nearly all others.
BITS, LONG_BITS = 1024, 4096
#: Upper ends of size bands grow by this factor.
GROWTH = 2.5
#: Parts beyond d + 1, as a share of d.
SPARE = 0.25
#: Cells in which part sketches are counted (a power of two), cells in one row of counts, and how many more than by chance a cell of rare sketches may hold.
CELLS, CELLS_A_ROW, COMMON = 1 << 20, 4096, 4
#: Rows of one part sketch, beyond what cells hold by chance, for each slice that they are dealt over.
SLICE_ROWS = 100_000
#: Candidate ids up to this number are sent to all tasks; more are joined by a shuffle.
BROADCAST_IDS = 500_000
#: Pairs still apart for each member above which another member of each group is compared with the rest first, and the share of links among those comparisons up to which this stops.
PAIRS_A_ROW, STALLED = 4, 0.1
#: Members of a group that one task compares with the whole group.
GROUP_SLICE = 1024
#: Texts and shingles that are worked on together, and ids of texts that a task remembers.
TEXTS, SHINGLES, REMEMBERED = 256, 1 << 17, 1 << 20


def band_ends(longest: int = 1 << 40) -> list[int]:
    """Exclusive upper ends of the size bands."""
    ends, now = [], 2
    while True:
        ends.append(now)
        if now > longest:
            return ends
        now = max(now + 1, int(now * GROWTH))


ENDS = np.array(band_ends(), np.int64)


def most_apart(n: int, other: int, num: int = NUM, den: int = DEN) -> int:
    """Largest symmetric difference of linked sets of these sizes."""
    return (n + other) * (den - num) // (den + num)


def parts_of(band: int, num: int = NUM, den: int = DEN) -> int:
    """Parts of the hash space in a band: more than any two linked sets in it differ in."""
    d = most_apart(int(ENDS[band]) - 1, int(ENDS[band]) - 1, num, den)
    return d + 1 + int(SPARE * d)


def bands_of(n: int, num: int = NUM, den: int = DEN) -> list[tuple[int, int]]:
    """Bands that a set of n elements is entered in, with the parts that it keeps there: its own band, and those above in which a linked set of n * den / num elements at most could lie."""
    if not n:
        return []
    band, largest, found = int(np.searchsorted(ENDS, n, "right")), n * den // num, []
    while True:
        end = int(ENDS[band])
        found.append((band, most_apart(n, min(largest, end - 1), num, den) + 1))
        if largest < end:
            return found
        band += 1


def part_sketches(sets: list[np.ndarray], num: int = NUM, den: int = DEN) -> tuple[np.ndarray, ...]:
    """All part sketches of sets in all their bands: sketch (mixed with the numbers of band and part), elements in the part, entry it belongs to; and of each entry its set and how many parts it keeps."""
    entries = [(k, band, keep) for k, s in enumerate(sets) for band, keep in bands_of(len(s), num, den)]
    owner, bands, keep = (np.array(x, np.int64) for x in zip(*entries, strict=True)) if entries else (np.empty(0, np.int64),) * 3
    if not entries:
        return np.empty(0, np.uint64), np.empty(0, np.int64), owner, owner, keep
    parts = np.array([parts_of(b, num, den) for b in range(int(bands.max()) + 1)])[bands]
    base = np.cumsum(parts) - parts
    hashes = np.concatenate([sets[k] for k in owner])
    size = np.array([len(sets[k]) for k in owner])
    where = (hashes % np.repeat(parts.astype(np.uint64), size)).astype(np.int64) + np.repeat(base, size)
    total = int(parts.sum())
    sig = np.zeros(total, np.uint64)
    np.bitwise_xor.at(sig, where, hashes)
    count = np.bincount(where, minlength=total)
    entry = np.repeat(np.arange(len(parts)), parts)
    tag = np.repeat(bands.astype(np.uint64) << np.uint64(32), parts) + (np.arange(total) - base[entry]).astype(np.uint64)
    sig ^= tag * np.uint64(0x9E3779B97F4A7C15)
    sig ^= sig >> np.uint64(32)
    sig *= np.uint64(0xD6E8FEB86659FD93)
    sig ^= sig >> np.uint64(32)
    return sig, count, entry, owner, keep


def cells_of(sig: np.ndarray, cells: int) -> np.ndarray:
    return (sig & np.uint64(cells - 1)).astype(np.int64)


def kept_parts(sets: list[np.ndarray], level: np.ndarray, num: int = NUM, den: int = DEN) -> tuple[np.ndarray, np.ndarray]:
    """(sketch, set) of the parts that come first by level (how common a sketch is), then by most elements, then by value. level: of each cell that a sketch can fall into."""
    sig, count, entry, owner, keep = part_sketches(sets, num, den)
    if not len(sig):
        return sig, entry
    order = np.lexsort((sig, (level[cells_of(sig, len(level))].astype(np.int32) << 8) - np.minimum(count, 255).astype(np.int32), entry))
    parts = np.bincount(entry)
    place = np.arange(len(order)) - np.repeat(np.cumsum(parts) - parts, parts)
    chosen = order[place < keep[entry]]  # entries lie in the same places before and after sorting
    return sig[chosen], owner[entry[chosen]]


def bit_sketch(hashes: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Parity of the number of hashes in each of the sketch's bits, as 64-bit words. A set's shorter sketches are its longer ones folded."""
    count = np.bincount(((hashes >> np.uint64(20)) % np.uint64(bits)).astype(np.int64), minlength=bits) & 1
    return np.packbits(count.astype(np.uint8)).view(np.int64)


def _chunks(column: pa.Array, words: int):
    """(first row, shingle sets) of a bounded number of texts and shingles at a time."""
    first, held, size = 0, [], 0
    for s in shingle_sets(column, words):
        held.append(s)
        size += len(s)
        if len(held) >= TEXTS or size >= SHINGLES:
            yield first, held
            first, held, size = first + len(held), [], 0
    if held:
        yield first, held


def _digests(column: pa.Array) -> list[bytes]:
    return [hashlib.md5(t.as_buffer() if t.is_valid else b"").digest() for t in column]


def _about(rows: DataFrame, words: int, num: int, den: int) -> DataFrame:
    """rows: (doc_id, text) → (doc_id, fp, n) of each row, and with chunk and cells also rows of counts: how many part sketches of this task fell into each cell."""
    ident = rows.schema["doc_id"].dataType.simpleString()

    def run(batches):
        cells, kind = np.zeros((room // wide, wide), np.uint32), None
        for batch in batches:
            kind = batch.column(0).type
            digests = _digests(batch.column(1))
            for first, sets in _chunks(batch.column(1), words):
                cells += np.bincount(cells_of(part_sketches(sets, num, den)[0], room), minlength=room).astype(np.uint32).reshape(cells.shape)
                n = len(sets)
                cols = [batch.column(0).slice(first, n), pa.array(digests[first : first + n], pa.binary()), pa.array([len(s) for s in sets], pa.int64())]
                yield pa.RecordBatch.from_arrays([*cols, pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], names=names)
        used = np.flatnonzero(cells.any(1)).tolist()
        if used:
            n = len(used)
            cols = [pa.nulls(n, kind), pa.nulls(n, pa.binary()), pa.nulls(n, pa.int64())]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(used, pa.int32()), pa.array([cells[k].tobytes() for k in used], pa.binary())], names=names)

    room, wide = CELLS, min(CELLS, CELLS_A_ROW)
    names = ["doc_id", "fp", "n", "chunk", "cells"]
    return rows.mapInArrow(slim(run), f"doc_id {ident}, fp binary, n bigint, chunk int, cells binary")


def _cell_counts(about: DataFrame) -> np.ndarray:
    """Part sketches in each cell, over all rows."""

    def run(batches):
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, c in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                held[k] = held.get(k, 0) + np.frombuffer(c.as_buffer(), np.uint32).astype(np.int64)
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([c.tobytes() for c in held.values()], pa.binary())], names=["chunk", "cells"])

    every = np.zeros(CELLS, np.int64)
    wide = min(CELLS, CELLS_A_ROW)
    for r in about.where("chunk is not null").select("chunk", "cells").repartition("chunk").mapInArrow(slim(run), "chunk int, cells binary").collect():  # CELLS counts
        every[r.chunk * wide : (r.chunk + 1) * wide] += np.frombuffer(r.cells, np.int64)
    return every


def _levels(count: np.ndarray, slice_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """How common the sketches of each cell are, on a log scale of what they have beyond chance (0 for up to COMMON), and the slices that they are dealt over."""
    mean = count.sum() / len(count)
    over = np.maximum(count - mean - 3 * mean**0.5, 0)
    level = np.where(over > COMMON, np.minimum(255, np.ceil(4 * np.log2(np.maximum(over / COMMON, 1)))), 0).astype(np.uint8)
    slices = 1 + np.minimum(over // slice_rows, 1 << 15).astype(np.uint16)
    return level, slices


def text_id(digests: list[bytes], clash: frozenset) -> np.ndarray:
    """Half of each MD5 as a 64-bit id: the first, or the second where different texts share the first."""
    both = np.frombuffer(b"".join(digests), ">i8").reshape(-1, 2).astype(np.int64)
    if not clash:
        return both[:, 0]
    return np.where(np.isin(both[:, 0], list(clash)), both[:, 1], both[:, 0])


def _half(fp: Column, k: int) -> Column:
    """The same in SQL: bytes of fp as a signed 64-bit number."""
    part = F.hex(F.substring(fp, 1 + 8 * k, 8))
    return F.conv(part, 16, -10).cast("bigint")


def _kept(rows: DataFrame, count: np.ndarray, clash: frozenset, words: int, num: int, den: int) -> DataFrame:
    """(sub, id, root) of each kept part sketch: sub is the sketch, or where its rows are dealt over slices the slice, with the sketch as root."""
    sent = rows.sparkSession.sparkContext.broadcast(_levels(count, SLICE_ROWS))  # 3 * CELLS bytes

    def run(batches):
        level, slices = sent.value
        sliced = slices.max(initial=1) > 1
        seen: set[int] = set()
        for batch in batches:
            ids = text_id(_digests(batch.column(0)), clash) if batch.num_rows else np.empty(0, np.int64)
            for first, sets in _chunks(batch.column(0), words):
                fresh = []
                for k in range(len(sets)):
                    if len(sets[k]) and (i := int(ids[first + k])) not in seen:
                        if len(seen) >= REMEMBERED:
                            seen.clear()
                        seen.add(i)
                        fresh.append(k)
                sig, of = kept_parts([sets[k] for k in fresh], level, num, den)
                if not len(sig):
                    continue
                who = ids[first + np.array(fresh)][of]
                root, sub = pa.nulls(len(sig), pa.int64()), sig
                if sliced:
                    s = slices[cells_of(sig, len(slices))].astype(np.uint64)
                    root = pa.array(sig.view(np.int64), pa.int64(), mask=s == 1)
                    mine = (who.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)) % s
                    sub = np.where(s > 1, (sig ^ (mine + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)) * np.uint64(0x9E3779B97F4A7C15), sig)
                yield pa.RecordBatch.from_arrays([pa.array(sub.view(np.int64)), pa.array(who), root], names=["sub", "id", "root"])

    return rows.select("text").mapInArrow(slim(run), "sub bigint, id bigint, root bigint")


def _groups(kept: DataFrame) -> DataFrame:
    """(gid, least, id): members of part sketches that several texts have, with the smallest member of their slice. The only shuffle of kept parts."""

    def run(batches):
        sub0 = id0 = root0 = None  # the group that goes on: its smallest id and root, whether that row was given, and the last id
        given, last = False, None
        for batch in batches:
            if not batch.num_rows:
                continue
            sub, ids = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            whole = np.asarray(batch.column(2).is_null().to_numpy(zero_copy_only=False))
            root = batch.column(2).fill_null(0).to_numpy()
            fresh = np.ones(len(sub), bool)
            fresh[1:] = (sub[1:] != sub[:-1]) | (ids[1:] != ids[:-1])
            fresh[0] = sub0 is None or sub[0] != sub0 or ids[0] != last
            last_ = ids[-1]
            sub, ids, whole, root = sub[fresh], ids[fresh], whole[fresh], root[fresh]
            held = sub0 is not None
            if held:
                sub, ids = np.concatenate([[sub0], sub]), np.concatenate([[id0], ids])
                whole, root = np.concatenate([[root0 is None], whole]), np.concatenate([[root0 or 0], root])
            begin = np.flatnonzero(np.concatenate([[True], sub[1:] != sub[:-1]]))
            size = np.diff(np.append(begin, len(sub)))
            least = np.repeat(ids[begin], size)
            out = np.repeat(size > 1, size) | ~whole
            tail_given = bool(out[-1]) or (held and len(begin) == 1 and given)
            if held and given:
                out[0] = False
            sub0, id0, root0 = sub[-1], least[-1], None if whole[-1] else root[-1]
            given, last = tail_given, last_
            if out.any():
                yield pa.RecordBatch.from_arrays([pa.array(np.where(whole, sub, root)[out]), pa.array(least[out]), pa.array(ids[out]), pa.array(~whole[out])], names=["gid", "least", "id", "sliced"])

    return kept.repartition("sub").sortWithinPartitions("sub", "id").mapInArrow(slim(run), "gid bigint, least bigint, id bigint, sliced boolean")


def _hash_sets(rows: DataFrame, ids: DataFrame, clash: frozenset, words: int) -> DataFrame:
    """(id, n, sketch, long, hashes) of the texts with these ids, each once; sketch and long have BITS and LONG_BITS bits."""
    chosen = None
    if ids.count() <= BROADCAST_IDS:
        chosen = rows.sparkSession.sparkContext.broadcast(np.sort(ids.toArrow()["id"].to_numpy()))  # 8 * BROADCAST_IDS bytes at most
    else:
        fp = F.unhex(F.md5(F.col("text").cast("binary")))
        low = _half(fp, 0)
        rows = rows.withColumn("id", F.when(low.isin(list(clash)), _half(fp, 1)).otherwise(low) if clash else low).join(ids, "id", "left_semi")

    def run(batches):
        seen: set[int] = set()
        for batch in batches:
            found = text_id(_digests(batch.column(0)), clash) if batch.num_rows else np.empty(0, np.int64)
            wanted = np.ones(len(found), bool)
            if chosen is not None:
                at = np.minimum(np.searchsorted(chosen.value, found), max(0, len(chosen.value) - 1))
                wanted = chosen.value[at] == found if len(chosen.value) else ~wanted
            take = []
            for k in np.flatnonzero(wanted).tolist():
                if (i := int(found[k])) not in seen:
                    if len(seen) >= REMEMBERED:
                        seen.clear()
                    seen.add(i)
                    take.append(k)
            if take:
                texts = batch.column(0).take(pa.array(take))
                for first, sets in _chunks(texts, words):
                    some = np.array(take[first : first + len(sets)])
                    lists = ([bit_sketch(s) for s in sets], [bit_sketch(s, LONG_BITS) for s in sets], [s.view(np.int64) for s in sets])
                    cols = [pa.array(found[some]), pa.array([len(s) for s in sets], pa.int64()), *(pa.array(x, pa.list_(pa.int64())) for x in lists)]
                    yield pa.RecordBatch.from_arrays(cols, names=["id", "n", "sketch", "long", "hashes"])

    return rows.select("text").mapInArrow(slim(run), "id bigint, n bigint, sketch array<bigint>, long array<bigint>, hashes array<bigint>").dropDuplicates(["id"])


def _may_link(num: int, den: int, long: bool = False) -> Column:
    """Whether sizes na, nb and bit sketches sa, sb allow a link: the sketches' Hamming distance is at most the symmetric difference that a link may have."""
    if long:
        apart = F.aggregate(F.zip_with("sa", "sb", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda x, y: x + y)
    else:
        apart = sum((F.bit_count(F.col("sa")[k].bitwiseXOR(F.col("sb")[k])) for k in range(1, BITS // 64)), F.bit_count(F.col("sa")[0].bitwiseXOR(F.col("sb")[0])))
    sizes = (F.col("na") * den >= F.col("nb") * num) & (F.col("nb") * den >= F.col("na") * num)
    return sizes & (apart * (den + num) <= (F.col("na") + F.col("nb")) * (den - num))


def _ends(about: DataFrame, end: str, *more, sketch: str = "sketch") -> DataFrame:
    return about.select(F.col("id").alias(end), F.col("n").alias("n" + end), F.col(sketch).alias("s" + end), *more)


def _near_enough(pairs: DataFrame, about: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs (a, b) whose long bit sketches allow a link. about: (id, n, long)."""
    return pairs.join(_ends(about, "a", sketch="long"), "a").join(_ends(about, "b", sketch="long"), "b").where(_may_link(num, den, long=True)).select("a", "b")


def _still_apart(members: DataFrame, every: DataFrame) -> tuple[DataFrame, int, int]:
    """Members (gid, id, component, many) of groups that hold several components, each set of members once, with the pairs of members in different components, and the number of such members."""
    placed = stage(members.join(every.select(F.col("node").alias("id"), "component"), "id", "left").withColumn("component", F.coalesce("component", "id")), "join-placed")
    mark = F.struct(*(F.bit_xor(F.col(f"x{k}")).alias(f"x{k}") for k in (1, 2)))
    by = placed.groupBy("gid", "component").agg(F.count(F.lit(1)).alias("k"), *(F.bit_xor(F.xxhash64("id", F.lit(k))).alias(f"x{k}") for k in (1, 2))).groupBy("gid")
    by = by.agg(F.count(F.lit(1)).alias("kinds"), F.sum("k").alias("many"), F.sum(F.col("k").cast("double") * F.col("k")).alias("same"), mark.alias("mark")).where("kinds > 1")
    by = stage(by.groupBy("mark", "many").agg(F.min("gid").alias("gid"), F.first("same").alias("same")), "join-kinds")
    r = by.agg(F.sum((F.col("many").cast("double") * F.col("many") - F.col("same")) / 2), F.sum("many")).first()
    spread = stage(placed.join(by.select("gid", "many"), "gid"), "join-spread")
    release(placed)
    return spread, int(r[0] or 0), int(r[1] or 0)


def _apart_in_groups(spread: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs (a, b) of one group but of different components whose bit sketches allow a link.

    The test is part of the join's condition, so pairs that fail it are never rows. spread: (gid, id, component, n, sketch, many), many being the group's members; one side of a
    large group is dealt over several tasks, the other goes to each.
    """
    slices = F.ceil(F.col("many") / GROUP_SLICE).cast("int")
    x = _ends(spread, "a", "gid", F.col("component").alias("ca"), F.pmod(F.xxhash64("id"), slices).cast("int").alias("slice"))
    y = _ends(spread, "b", F.col("gid").alias("gid_b"), F.col("component").alias("cb"), F.explode(F.sequence(F.lit(0), slices - 1)).alias("slice_b"))
    met = (F.col("gid") == F.col("gid_b")) & (F.col("slice") == F.col("slice_b")) & (F.col("a") < F.col("b")) & (F.col("ca") != F.col("cb"))
    return x.join(y, met & _may_link(num, den)).select("a", "b").distinct()


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Of staged pairs (a, b) those whose hash sets are alike enough. Only the sets of such pairs are shuffled."""
    if pairs.count() <= BROADCAST_IDS:
        ids = pairs.select(F.col("a").alias("id")).unionAll(pairs.select("b")).distinct()
        sets = sets.join(F.broadcast(ids), "id", "left_semi")
    left = sets.select(F.col("id").alias("a"), F.col("hashes").alias("ha"))
    right = sets.select(F.col("id").alias("b"), F.col("hashes").alias("hb"))
    joined = pairs.join(left, "a").join(right, "b").withColumn("shared", F.size(F.array_intersect("ha", "hb")))
    return joined.where(den * F.col("shared") >= num * (F.size("ha") + F.size("hb") - F.col("shared"))).select("a", "b")


def jaccard_components(docs: DataFrame, words: int = WORDS, num: int = NUM, den: int = DEN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (smallest id reachable over links)."""
    rows = docs.select(F.col(id_col).alias("doc_id"), whole_text(text_col).alias("text"))
    about = stage(_about(rows, words, num, den), "join-rows", BATCH)
    each = about.where("chunk is null")
    texts = stage(each.groupBy("fp").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n")), "join-texts")
    # about k * k / 2 ** 65 of k texts
    clash = frozenset(r.id for r in texts.groupBy(_half(F.col("fp"), 0).alias("id")).agg(F.count(F.lit(1)).alias("k")).where("k > 1").collect())
    low = _half(F.col("fp"), 0)
    texts = texts.withColumn("id", F.when(low.isin(list(clash)), _half(F.col("fp"), 1)).otherwise(low) if clash else low)
    groups = stage(_groups(_kept(rows, _cell_counts(about), clash, words, num, den)), "join-groups", BATCH)
    slices = groups.where("sliced").select("gid", "least").distinct()
    first = slices.groupBy("gid").agg(F.min("least").alias("a"))
    stars = groups.where("least <> id").select(F.col("least").alias("a"), F.col("id").alias("b")).unionByName(slices.join(first, "gid").where("a <> least").select("a", F.col("least").alias("b")))
    ids = stage(groups.select("id").distinct(), "join-ids")
    sets = stage(_hash_sets(rows, ids, clash, words), "join-sets", BATCH)
    slim = sets.select("id", "n", "long")
    stars = stage(_near_enough(stars.distinct(), slim, num, den), "join-stars")
    links = stage(_verified(stars, sets, num, den), "join-links")
    every = stage(connected_components(links), "join-first")
    # all have been compared with the smallest of their slice
    spread, pairs, size = _still_apart(groups.where("sliced or least <> id").select("gid", "id"), every)
    turn = 0
    while pairs > PAIRS_A_ROW * size:
        # one more member of each group stands for it, another one each time, but the same one in groups that hardly differ
        stands = spread.groupBy("gid").agg(F.min(F.struct(F.xxhash64("id", F.lit(turn)), F.col("id").alias("a"), F.col("component").alias("ca"))).alias("s")).select("gid", "s.a", "s.ca")
        met = spread.join(stands, "gid").where(F.col("component") != F.col("ca")).select(F.least("a", "id").alias("a"), F.greatest("a", "id").alias("b")).distinct()
        met = stage(met, "join-met")
        new = stage(_verified(stage(_near_enough(met, slim, num, den), "join-stars"), sets, num, den), "join-links")
        links, turn = links.unionByName(new), turn + 1
        if new.count() <= STALLED * met.count():
            break
        every = stage(connected_components(links), "join-first")
        spread, pairs, size = _still_apart(spread.select("gid", "id"), every)
    close = stage(_apart_in_groups(spread.join(sets.select("id", "n", "sketch"), "id"), num, den), "join-close")
    more = stage(_verified(stage(_near_enough(close, slim, num, den), "join-near"), sets, num, den), "join-more")
    if turn or not more.isEmpty():
        every = stage(connected_components(links.unionByName(more)), "join-all")
    # components by the smallest id of their rows
    placed = texts.join(every.select(F.col("node").alias("id"), "component"), "id").select("fp", "component", "doc_id")
    named = placed.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    named = placed.join(named, "component").select("fp", "component_id")
    known = stage(texts.select("fp", "n", "doc_id").join(named, "fp", "left").select("fp", "n", F.coalesce("component_id", "doc_id").alias("component_id")), "join-known")
    release(groups, ids, sets, stars, links, every, texts)
    return each.select("doc_id", "fp").join(known, "fp").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") == 0, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))
