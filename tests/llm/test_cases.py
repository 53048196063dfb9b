"""Brute-force versions and defined cases."""

import random
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from cmpjoin.llm import bottom_k, mixing, neighbour_vote, queries, redirects, subword_lattice, telephony, token_files
from cmpjoin.llm.queries import RULES, vocabulary_path

from .test_operators import SF, brute_components, docs, words


def test_join_equals_its_sql(spark):
    c = duckdb.connect()
    c.execute(f"create view documents as select * from '{SF}/documents.parquet'")
    got = Counter((r.doc_id, r.n_shingles, r.component_id) for r in queries.op9_parity_join(spark, SF).collect())
    assert got == Counter(c.execute(f"select doc_id, n_shingles, component_id from ({queries.OP9_SQL})").fetchall())


def test_aliases_carry_blocks(spark):
    """Blocks go over canonical, refresh and redirect edges in both directions; a page's own rule, allow above all, stays."""

    def tag(kind, to):
        return f"<link rel='canonical' href=\"{to}\">" if kind == "c" else f'<META http-equiv=refresh content="0; url={to}">'

    rows = [
        (1, "http://x.net/es/1", None),  # blocked by rule
        (2, "http://free.org/a", tag("c", "http://x.net/es/1#top")),
        (3, "https://free.org/b?q=1&r=2", tag("r", "/a")),
        (4, "http://free.org/c", None),  # by a redirect to 3
        (5, "http://www.example.com/en/kept", tag("c", "http://free.org/a")),  # own allow
        (6, "http://free.org/d", tag("c", "http://other.org/")),
        (7, "http://other.org/", "<p>"),
        (8, "http://free.org/c", "<p>again"),
        (9, None, tag("c", "http://x.net/es/1")),
        (10, "no address", tag("c", "http://x.net/es/1")),
    ]
    pages = spark.createDataFrame([(*r, "x", "y") for r in rows], "page_id bigint, url string, html string, host string, component string")
    moved = spark.createDataFrame([("http://FREE.org/c", "https://free.org/b?q=1&r=2"), (None, "http://free.org/d"), ("http://lost.org/", None)], "source string, target string")
    got = {r.page_id: r.verdict for r in redirects.judge(pages, RULES, moved).collect()}
    assert got == {1: "block", 2: "block", 3: "block", 4: "block", 5: "allow", 6: "allow", 7: "allow", 8: "block", 9: "allow", 10: "allow"}


@pytest.mark.parametrize("kind", ["mulaw", "alaw", "adpcm", "pcm"])
def test_stored_pcm(spark, kind):
    rows = [(1, "some text of a few bytes " * 9), (2, ""), (3, None)]
    stored = telephony.store_media(docs(spark, rows), kind)
    media = {r.doc_id: bytes(r.media) for r in stored.collect()}
    assert {i: telephony.unwav(m)[2] for i, m in media.items()} == {i: telephony.payload_of(t or "")[1] for i, t in rows}
    tag, rate, data, align = telephony.unwav_blocks(media[1])
    assert (tag, rate, align) == (telephony.FORMAT[kind], 8000, {"adpcm": 64, "pcm": 2}.get(kind, 1))
    raw = np.frombuffer(data, np.uint8)
    if kind == "adpcm":
        x = telephony.decode_adpcm(raw.reshape(-1, 64)).ravel()
    else:
        x = raw.view("<i2") if kind == "pcm" else (telephony.mulaw_table() if kind == "mulaw" else telephony.alaw_table())[raw]
    n = x.astype(int).tolist()
    at = lambda k: n[min(max(k, 0), len(n) - 1)]
    want = [v for k in range(len(n)) for v in (n[k], max(-32768, min(32767, (9 * (at(k) + at(k + 1)) - at(k - 1) - at(k + 2) + 8) >> 4)))]
    pcm = {r.doc_id: bytes(r.pcm) for r in telephony.expand_media(stored).collect()}
    tag, rate, data = telephony.unwav(pcm[1])
    assert (tag, rate) == (1, 16000) and np.frombuffer(data, "<i2").tolist() == want
    assert pcm[2] == pcm[3]


def test_mix_targets_and_rates(spark):
    """Targets by sharing again until none is above its limit, and rates that meet them."""
    rnd = random.Random(4)
    sizes = [("b", 40), ("a", 900), (None, 300), ("c", 5), ("", 0)]
    rows = [(k, " ".join("w" for _ in range(rnd.randint(0, 40))) or None, s) for s, n in sizes for k in range(n)]
    frame = spark.createDataFrame([(1000 * j + k, t, s, 1) for j, (k, t, s) in enumerate(rows)], "doc_id bigint, text string, source string, size int")
    got = mixing.mix(frame).collect()
    of = {r[0]: r[1] for r in frame.select("doc_id", "source").collect()}
    total = Counter()
    for j, (k, t, s) in enumerate(rows):
        total[s] += len(words(t))
    order = [*sorted(s for s in total if s is not None), None]
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(order)}
    target, open_, left = {}, set(order), float(sum(total.values()))
    while open_:
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        above = {s for s in open_ if share[s] > 3 * total[s] + 1e-9}
        if not above:
            target |= share
            break
        target |= {s: 3.0 * total[s] for s in above}
        left -= sum(3 * total[s] for s in above)
        open_ -= above
    for r in got:
        assert r.source_size == total[of[r.doc_id]] and abs(r.target - target[of[r.doc_id]]) < 1e-6 * max(1, r.target)
        assert r.source_size == 0 or abs(r.rate - min(3, r.target / r.source_size)) < 1e-6
    assert Counter(r.taken // r.size for r in got if r.size).keys() <= {0, 1, 2, 3}
    with pytest.raises(RuntimeError):
        classes = spark.createDataFrame([("va", 10, 5)], "key string, size bigint, n bigint")
        mixing.solved_rates(classes, spark.createDataFrame([("va", 50, 1e-9)], "key string, source_size bigint, target double"), steps=2)


def brute_sketch(text, k=bottom_k.K):
    return sorted({int(h) for h in bottom_k.shingle_hashes(text)})[:k]


def brute_likeness(a, b, k=bottom_k.K):
    if not a and not b:
        return 1.0
    union = sorted({*a, *b})[:k]
    return sum(x in a and x in b for x in union) / len(union)


def test_fingerprints_by_brute_force(spark):
    rnd = random.Random(5)
    rows = [(3 * k, " ".join(f"w{rnd.randrange(60)}" for _ in range(rnd.choice((0, 2, 30, 700))))) for k in range(24)]
    rows += [(100, rows[3][1]), (101, rows[3][1]), (102, None)]
    for ident in ("bigint", "string"):
        frame = docs(spark, rows).withColumn("doc_id", F.col("doc_id").cast(ident))
        got = {int(r.doc_id): r for r in bottom_k.neighbour_likeness(frame, ranges=5).collect()}
        ordered = sorted(rows, key=(lambda r: r[0]) if ident == "bigint" else (lambda r: str(r[0])))
        for at, (i, t) in enumerate(ordered):
            t, after = t or "", ordered[(at + 1) % len(ordered)][1] or ""
            edited = t[: len(t) - len(t) // 4] + after[: len(t) // 4]
            own = brute_sketch(t)
            assert bottom_k.from_string(got[i].fingerprint).tolist() == own
            assert (got[i].near_edited, got[i].near_next) == (brute_likeness(own, brute_sketch(edited)), brute_likeness(own, brute_sketch(after))), (ident, i)


def test_merged_sketches(spark):
    rnd = random.Random(6)
    texts = [(k, " ".join(f"w{rnd.randrange(3000)}" for _ in range(200))) for k in range(12)] + [(50, None)]
    prints = bottom_k.fingerprints(docs(spark, texts)).withColumn("part", F.when(F.col("doc_id") < 50, F.col("doc_id") % 2))
    got = {r.part: bottom_k.from_string(r.fingerprint) for r in bottom_k.merged(prints, ["part"]).collect()}
    sets = {p: sorted({int(h) for k, t in texts[:12] if k % 2 == p for h in bottom_k.shingle_hashes(t)}) for p in (0, 1)}
    assert {p: got[p].tolist() for p in (0, 1)} == {p: s[: bottom_k.K] for p, s in sets.items()} and len(got[None]) == 0
    assert abs(bottom_k.distinct(got[0]) / len(sets[0]) - 1) < 0.25
    assert bottom_k.containment(got[0][:100], got[0][:100]) == 1.0


def test_votes_by_brute_force(spark):
    real, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    bags, shapes, y, shares = neighbour_vote.labelled_sample(real, labels)
    model = neighbour_vote.fit(bags, shapes, y, shares)
    texts = [r.text or "" for r in real.orderBy("doc_id").limit(40).collect()]
    got = model.scores(texts)
    for t, s in zip(texts, got, strict=True):
        near = sorted(((-float(v @ model.latent([t])[0]), k) for k, v in enumerate(model.vectors)))[: model.neighbours]
        vote = [(max(0.0, -d) ** 8 * model.weights[k], model.labels[k]) for d, k in near]
        want = sum(v for v, label in vote if label == 1) / sum(v for v, _ in vote) if t else model.prior
        assert abs(s - want) < 1e-3
    assert shares == Counter(r.quality for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 != 2)


def test_votes_cases(spark):
    few = spark.createDataFrame([(k, f"text number {k} of some words", "x", 7) for k in (1, 1, 2)] + [(None, None, "x", 7), (3, "", None, None)], "doc_id bigint, text string, score string, label int")
    none = spark.createDataFrame([], "doc_id bigint, quality int")
    got = neighbour_vote.classify(few, none).collect()
    assert len(got) == 5 and {r.score for r in got} == {0.5} and {r.predicted for r in got} == {0}
    some = spark.createDataFrame([("1", 1), ("2", 0), ("3", None)], "doc_id string, quality int")
    got = neighbour_vote.classify(few, some).collect()
    assert len(got) == 5 and len({r.score for r in got if r.doc_id == 1}) == 1
    assert neighbour_vote.classify(few.where("false"), some).count() == 0


def test_byte_encoder_is_the_library(spark):
    path = vocabulary_path("byte_bpe_50k.json")
    library, mine, rnd = Tokenizer.from_file(path), token_files.byte_encoder(path), random.Random(7)
    texts = [r.text or "" for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    signs = [chr(c) for c in range(32, 127)] + list("\n\t\r\0é漢😀’  ́ß") + ["<|endoftext|>", "  ", "'re", "0x", "don't"]
    texts += ["".join(rnd.choice(signs) for _ in range(rnd.randint(0, 60))) for _ in range(2000)]
    for t in texts:
        assert mine.encode(t) == library.encode(t, add_special_tokens=False).ids, t


def test_token_files_cases(spark):
    path = vocabulary_path("byte_bpe_50k.json")
    none = docs(spark, []).where("false")
    assert token_files.read_documents(spark, token_files.write_token_files(none, path)).count() == 0
    rows = spark.createDataFrame([(None, "a b"), (5, "x"), (5, "x"), (5, "yy"), (2, None)], "doc_id bigint, text string")
    got = sorted((r.start, r.doc_id) for r in token_files.read_documents(spark, token_files.write_token_files(rows, path)).collect())
    assert [i for _, i in got] == [None, 2, 5, 5, 5]


def test_lattice_by_listing_all_segmentations():
    pieces = ["▁", "a", "b", "ab", "▁a", "ba", "▁ab"]
    logp = np.log(np.array([0.1, 0.15, 0.1, 0.2, 0.1, 0.05, 0.1, 0.1, 0.1]))
    lattice = subword_lattice.Lattice(pieces, logp)

    def total(s):
        if not s:
            return 1.0
        out = sum(np.exp(logp[k]) * total(s[len(p) :]) for k, p in enumerate(pieces) if s.startswith(p))
        return out if s[0] in pieces else out + np.exp(logp[-2]) * 256.0 ** -len(s[0].encode()) * total(s[1:])

    texts = ["a", "ab", "abab", "bbaab", "aé", "漢b", "x"]
    assert np.allclose(np.exp(lattice.log_likelihood(texts)), [total("▁" + t) for t in texts])


def test_lattice_base_and_counts(spark):
    rows = [(k, t) for k, t in enumerate(["a b c a", "A b\x0bd", None, "", "d e", "zz a", "b b b"] * 4)]
    got = {r.doc_id: r for r in subword_lattice.score(docs(spark, rows), vocabulary_path("piece_bpe_32k.model")).collect()}
    train, count = [t for i, t in rows if zlib.crc32(str(i).encode()) % 7 != 2], Counter()
    for t in train:
        count.update([*words(t), "\n"])
    n, v = sum(count.values()), len(count)
    for i, t in rows:
        tokens = [*words(t), "\n"]
        r = got[i]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(tokens), sum(count[w] > 0 for w in tokens), n)
        assert abs(r.base_score - sum(np.log10((count[w] + 1) / (n + v + 1)) for w in tokens)) < 1e-6


def test_pipeline_by_brute_force(spark, tmp_path):
    """Each stage against a plain version on what the one before kept, with nulls, empty texts, repeated ids and copies."""
    real = [(r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(70).collect()]
    near = [(5000 + k, f"{r[1]} one more word", r[2], r[3], 1) for k, r in enumerate(real[:15])]
    rows = [*real, *near, (real[3][0], real[4][1], "en", None, 2), (6001, None, None, None, None), (6002, "", "en", "s", 0)]
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{SF}/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    at = str(tmp_path)
    table = spark.read.parquet(f"{at}/documents.parquet")
    tell = lambda df: Counter(tuple(r) for r in df.select("doc_id", "text", "lang", "source", "n_chars").collect())
    good = corpus_pipeline.keep_good(spark, table, at)
    model = neighbour_vote.fit(*neighbour_vote.labelled_sample(table, spark.read.parquet(f"{at}/labels.parquet")))
    assert tell(good) == Counter(r for r in rows if round(float(model.scores([r[1] or ""])[0]), 9) >= 0.7)
    rows = list(tell(good).elements())
    alone = corpus_pipeline.one_of_each(spark, good, at)
    groups = brute_components([(k, r[1]) for k, r in enumerate(rows)])
    named = {}
    for k, r in enumerate(rows):
        named.setdefault(groups[k][1], []).append(r[0])
    gone = {r[0] for k, r in enumerate(rows) if groups[k][0] and min(named[groups[k][1]]) != r[0]}
    rows = [r for r in rows if r[0] not in gone]
    assert gone and tell(alone) == Counter(rows)
    alone = spark.createDataFrame(rows, schema)
    copies = {(r.doc_id, r.size): r.copies for r in mixing.mix(alone).collect()}
    rows = [r for r in rows for _ in range(copies[r[0], len(words(r[1]))])]
    assert tell(corpus_pipeline.to_weights(spark, alone, at)) == Counter(rows)
    t = Tokenizer.from_file(vocabulary_path("word_bpe_49k.json"))
    got = corpus_pipeline.run(spark, at)
    assert Counter((r.doc_id, r.n_tokens) for r in got.collect()) == Counter((r[0], len(t.encode(r[1] or "", add_special_tokens=False).ids)) for r in rows)
    for step in (corpus_pipeline.keep_good, corpus_pipeline.tokens):
        assert step(spark, table.where("false"), at).count() == 0
