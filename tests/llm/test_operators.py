import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from cmpjoin.llm import bottom_k, bpe_backtrack, line_blocks, mixing, neighbour_vote, parity_join, redirects, subword_lattice, telephony, token_files
from cmpjoin.llm.queries import RULES, vocabulary_path

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, rate int, n int, part int, component int"
ODD = [(1, None), (2, ""), (3, "one two"), (4, "one two"), (5, "a b c d e f g h\ti"), (6, "A b c d e f g h i"), (7, "é漢字 \x00 <|endoftext|> don't  'LL"), (8, "x " * 30000)]


def docs(spark, rows):
    return spark.createDataFrame([(i, t, None, None if i % 2 else "s", None, 1, 2, 3, 4) for i, t in rows], SCHEMA)


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def brute_components(rows, n=5):
    def shingles(t):
        w = words(t)
        return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()

    sets = {i: shingles(t) for i, t in rows}
    comp = {i: i for i in sets}

    def root(x):
        while comp[x] != x:
            x = comp[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                comp[y] = x
    return {i: (len(sets[i]), root(i)) for i in sets}


def test_jaccard_join_against_brute_force(spark):
    rnd = random.Random(1)
    vocabulary = [f"w{k}" for k in range(40)]
    passage = [rnd.choice(vocabulary) for _ in range(60)]
    rows = list(ODD)
    for k in range(60):
        # a passage that many share, and a rest of varying length: components inside one group
        rows.append((100 + k, " ".join(passage + [rnd.choice(vocabulary) for _ in range(rnd.choice((0, 3, 8, 20, 60)))])))
    for k in range(40):
        w = rows[20 + k][1].split()
        w[rnd.randrange(len(w))] = "other"
        rows.append((300 + k, " ".join(w)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in parity_join.jaccard_components(docs(spark, rows)).collect()}
    assert got == brute_components(rows)


@pytest.mark.parametrize("slice_, pairs, cells, rows_a_slice", [(4, 4, 1 << 20, 100_000), (1024, 0, 1 << 6, 3), (4, 4, 1 << 20, 1)])
def test_group_slices(spark, monkeypatch, slice_, pairs, cells, rows_a_slice):
    monkeypatch.setattr(parity_join, "SLICE_ROWS", rows_a_slice)
    monkeypatch.setattr(parity_join, "GROUP_SLICE", slice_)
    monkeypatch.setattr(parity_join, "PAIRS_A_ROW", pairs)
    monkeypatch.setattr(parity_join, "CELLS", cells)
    real = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in real.select("doc_id", "text").collect()]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in parity_join.jaccard_components(real).collect()}
    assert got == brute_components(rows)


def test_jaccard_join_of_repeated_and_null_ids(spark):
    """Rows are linked by their texts, whatever their ids."""
    a, b = (" ".join(f"{c}{k}" for k in range(60)) for c in "ab")
    rows = [(1, a), (1, b), (2, b + " x"), (3, a + " y"), (None, b + " z"), (None, None), (9, None), (9, "alone"), (8, "alone")]
    got = sorted(((r.doc_id, r.n_shingles, r.component_id) for r in parity_join.jaccard_components(docs(spark, [(i, t) for i, t in rows if i] ).select("doc_id", "text").unionAll(spark.createDataFrame([(t,) for i, t in rows if not i], "text string").select(F.lit(None).cast("bigint"), "text"))).collect()), key=str)
    assert got == sorted([(1, 56, 1), (1, 56, 1), (2, 57, 1), (3, 57, 1), (None, 57, 1), (None, 0, None), (9, 0, 9), (9, 1, 8), (8, 1, 8)], key=str)


def test_text_ids(spark):
    """Ids in SQL and in numpy agree, with and without clashes."""
    rows = spark.range(500).select(F.unhex(F.md5(F.col("id").cast("string"))).alias("fp"))
    fps = [bytes(r.fp) for r in rows.collect()]
    halves = rows.select(parity_join._half(F.col("fp"), 0).alias("low"), parity_join._half(F.col("fp"), 1).alias("high")).collect()
    assert [r.low for r in halves] == parity_join.text_id(fps, frozenset()).tolist()
    clash = frozenset(r.low for r in halves[::3])
    assert [r.high if r.low in clash else r.low for r in halves] == parity_join.text_id(fps, clash).tolist()


def test_backtracking_encoder(spark):
    path = vocabulary_path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    real = [(r.doc_id + 1000, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    rows = ODD + real
    got = {r.doc_id: r for r in bpe_backtrack.encode_decode(docs(spark, rows), path).collect()}
    for i, text in rows:
        ids = t.encode(text or "", add_special_tokens=False).ids
        back = t.decode(ids, skip_special_tokens=False)
        want = (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(back.encode()).hexdigest())
        assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == want, i


def test_token_files(spark):
    path = vocabulary_path("byte_bpe_50k.json")
    t, start = Tokenizer.from_file(path), 0
    files = token_files.write_token_files(docs(spark, ODD), path)
    got = {r.doc_id: r for r in token_files.read_documents(spark, files).collect()}
    for i, text in ODD:
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 0]
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())), i
        start += len(ids)


def test_media_round_trip(spark):
    got = {r.doc_id: r for r in telephony.media_digest(docs(spark, ODD)).collect()}
    for i, text in ODD:
        raw = (text or "").encode()
        padded = raw + bytes(64 - len(raw) % 64 if len(raw) % 64 or not raw else 0)
        r = got[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
    assert got[1].media_sha256 == got[2].media_sha256 and got[3].feature == got[4].feature


def test_mix(spark):
    rnd = random.Random(2)
    rows = ODD + [(1000 + k, "w " * rnd.randint(1, 200)) for k in range(400)]
    got = mixing.mix(docs(spark, rows)).collect()
    assert len(got) == len(rows) and all(r.taken <= 3 * r.size for r in got)
    assert {r.doc_id: r.size for r in got} == {i: len(words(t)) for i, t in rows}
    for target in {r.target for r in got}:
        taken = sum(r.taken for r in got if r.target == target)
        assert abs(taken - target) <= 0.05 * target
    assert sorted(map(tuple, got)) == sorted(map(tuple, mixing.mix(docs(spark, rows)).collect()))


def test_bottom_k(spark):
    real = spark.read.parquet(f"{SF}/documents.parquet")
    rows = sorted((r.doc_id, r.text or "") for r in real.select("doc_id", "text").collect())
    got = {r.doc_id: r for r in bottom_k.neighbour_likeness(real).collect()}
    for at, (i, text) in enumerate(rows):
        after = rows[(at + 1) % len(rows)][1]
        cut = len(text) // 4
        edited = text[: len(text) - cut] + after[:cut]
        assert got[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= got[i].near_edited <= 1 and 0 <= got[i].near_next <= 1
    a, b = (bottom_k.sketch(" ".join(x)) for x in ([f"w{k}" for k in range(900)], [f"w{k}" for k in range(300, 1200)]))
    assert abs(bottom_k.resemblance(a, b) - 0.5) < 0.12


def test_lattice_scores(spark):
    real = spark.read.parquet(f"{SF}/documents.parquet")
    got = subword_lattice.score(real, vocabulary_path("piece_bpe_32k.model")).collect()
    assert len(got) == real.count()
    assert all((zlib.crc32(str(r.doc_id).encode()) % 7 == 2) == r.held_out and r.score < 0 for r in got)


def test_lattice_stems_do_not_depend_on_head(spark, monkeypatch):
    """Few or many words sent to the tasks: the same scores, as known stems have their edges either way."""
    rows = [(k, f"common common common, rare{k % 40} rare{k % 40}. odd{k}, odd{k} odd{k + 1}!? odd{k + 1}") for k in range(60)]
    path = vocabulary_path("piece_bpe_32k.model")
    want = {r.doc_id: r for r in subword_lattice.score(docs(spark, rows), path).collect()}
    for head in (0, 1, 20):
        monkeypatch.setattr(subword_lattice, "HEAD", head)
        got = {r.doc_id: r for r in subword_lattice.score(docs(spark, rows), path).collect()}
        for i, r in want.items():
            assert got[i].n_known == r.n_known and abs(got[i].score - r.score) < 1e-6 and abs(got[i].base_score - r.base_score) < 1e-6, (head, i)


def test_lattice_fits_all_words(spark, monkeypatch):
    """Scores are those of nine steps over all distinct training words, summed in log space, whatever sample sizes are set."""
    monkeypatch.setattr(subword_lattice, "FIRST_WORDS", 16, raising=False)
    path = vocabulary_path("piece_bpe_32k.model")
    rows = [(k, f"alpha{k} beta{k}, alpha{k}. 漢{k} é\U0001f600{k} " + ("z\u0378" * 90 if k == 3 else "q" * 5000 if k == 4 else "")) for k in range(60)]
    count = {}
    for _, t in rows:
        for w in words(t):
            count[w] = count.get(w, 0) + 1
    n = sum(count.values())
    stems = {w.encode(): float(np.log(c / n)) for w, c in count.items()}
    want = subword_lattice.start(path, stems)
    for _ in range(9):
        want = want.refitted(want.expected(sorted(count)))
    got = []
    real = subword_lattice.fit
    monkeypatch.setattr(subword_lattice, "fit", lambda *a, **k: got.append(real(*a, **k)) or got[-1])
    subword_lattice.score(docs(spark, rows), path, learn=F.lit(True))
    assert np.abs(got[0].logp - want.logp).max() < 1e-6


def test_lattice_shares_common_beginnings():
    """Each common beginning is summed once, and tries give what log space gives word by word: with unknown characters, closing marks, repeated, long and improbable words."""
    path = vocabulary_path("piece_bpe_32k.model")
    texts = sorted([f"international{a}{b}" for a in "abcdefgh" for b in "xyz"] + ["a", "a.", "a,", "ab.!", "...", "a", "漢字é", "\U0001f600\U0001f600,", "z\u0378" * 90, "q" * 300, "\u0378" * 200 + "."])
    stem_c = np.array([7 if subword_lattice.stem_of(w) and len(w) != 4 else 0 for w in texts])
    lattice, shares = subword_lattice.start(path), subword_lattice.log_shares(stem_c, 100)
    trie, ends, marks = subword_lattice.Trie.of(lattice.pieces, texts, stem_c > 0)
    use, rest = lattice.expected_by_trie(trie, ends, marks, stem_c / 100)
    assert 0 < len(rest) < 5
    assert np.allclose(use + lattice.expected([texts[k] for k in rest], shares[rest]), lattice.expected(texts, shares), rtol=1e-9, atol=1e-12)
    back = texts[::-1]
    assert np.allclose(lattice.log_likelihood(back, shares[::-1]), lattice._in_log_space(back, shares[::-1]), rtol=1e-12)
    alike = texts[texts.index("internationalax") : texts.index("internationalax") + 24]
    one = len(subword_lattice.Trie.of(lattice.pieces, alike[:1], np.zeros(1, bool))[0].src)
    assert len(subword_lattice.Trie.of(lattice.pieces, alike, np.zeros(24, bool))[0].src) < 4 * one


def test_lattice_words_and_parts(spark, monkeypatch):
    """Words are counted as split by ASCII white space alone, and small tries and parts give the same scores."""
    odd = ["A b\x0bB\x0c\x1cb \x85É é\u2003x", " a\t\r\nb  ", "", "\x0b", "ÀB àb. àb", "a. b, b, Q\u0378" * 30, "a"]
    rows = [(k, t) for k, t in enumerate(odd * 5)]
    count = {}
    for _, t in rows:
        for w in words(t):
            count[w] = count.get(w, 0) + 1
    assert {r.word: r.c for r in subword_lattice.word_counts(docs(spark, rows)).collect()} == count
    path = vocabulary_path("piece_bpe_32k.model")
    want = {r.doc_id: r for r in subword_lattice.score(docs(spark, rows), path).collect()}
    for name, size in (("BLOCK", 2), ("PART", 2), ("FITTED", 3)):
        monkeypatch.setattr(subword_lattice, name, size)
    got = {r.doc_id: r for r in subword_lattice.score(docs(spark, rows), path).collect()}
    assert got.keys() == want.keys() == {k for k, _ in rows}
    for i, r in want.items():
        assert got[i].n_tokens == len(words(rows[i][1])) + 1 and got[i].n_known == r.n_known and abs(got[i].score - r.score) < 1e-6


@pytest.mark.xfail(reason="open: on small tables held-out texts score below the base, which counts every unseen word as one and the same token; figures in the README")
def test_lattice_beats_base(spark):
    got = subword_lattice.score(spark.read.parquet(f"{SF}/documents.parquet"), vocabulary_path("piece_bpe_32k.model")).where("held_out")
    both = got.agg(F.sum("score").alias("score"), F.sum("base_score").alias("base")).first()
    assert both.score > both.base


def test_neighbour_vote(spark):
    real, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = {r.doc_id: r for r in neighbour_vote.classify(real, labels).collect()}
    held = [(got[r.doc_id].score, r.quality) for r in labels.collect() if r.doc_id in got and got[r.doc_id].held_out]
    pairs = [(a, b) for a, x in held for b, y in held if x == 1 and y == 0]
    assert sum((a > b) + 0.5 * (a == b) for a, b in pairs) / len(pairs) > 0.85


def test_rules_and_pages(spark):
    rows = [(1, "http://a.example.com/en/x", None), (2, "http://www.EXAMPLE.com/en/y?q", "<p>"), (3, None, None), (4, "nothing", ""), (5, "http://x.net/es/1#f", "<html>")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in redirects.judge(pages, RULES).select("page_id", "host", "path", "rule", "verdict").collect()}
    assert got[1] == ("a.example.com", "/en/x", "example.com/en/", "block")
    assert got[2] == ("www.example.com", "/en/y", "www.example.com/en/", "allow")
    assert got[3][:3] == ("", "", None) and got[4][:3] == ("", "", None)
    assert got[5] == ("x.net", "/es/1", "net/es/", "block")
    assert {r.page_id: r.text for r in line_blocks.extract(pages).collect()}[3] == ""


def test_empty_tables(spark):
    none = docs(spark, []).where(F.lit(False))
    pages = spark.createDataFrame([], "page_id bigint, url string, html string")
    for make in (
        lambda: parity_join.jaccard_components(none),
        lambda: mixing.mix(none),
        lambda: bottom_k.neighbour_likeness(none),
        lambda: telephony.media_digest(none),
        lambda: bpe_backtrack.encode_decode(none, vocabulary_path("word_bpe_49k.json")),
        lambda: subword_lattice.score(none, vocabulary_path("piece_bpe_32k.model")),
        lambda: redirects.judge(pages, RULES),
        lambda: line_blocks.extract(pages),
    ):
        assert make().count() == 0


ARTICLE = "A long first paragraph of the article that alone weighs enough to be found, whatever stands beside it."


def page(*parts):
    return "<html><head><title>no</title><style>p{}</style></head><body>" + "".join(parts) + "</body></html>"


def test_line_blocks_on_pages_that_mark_no_article():
    menu = "<div>" + "".join(f"<div><a href=/{k}>entry {k} of a menu</a></div>" for k in range(8)) + "</div>"
    body = f"<p>{ARTICLE}</p><p>Short.</p><p><a href=x>all of it a link</a></p><p>Another {ARTICLE}</p>"
    far = "<div></div>" * 4 + "<div>Imprint</div>"
    text = f"{ARTICLE} Short. all of it a link Another {ARTICLE}"
    assert line_blocks.main_text(page(menu, body, far)) == text
    # a wider window bridges the empty lines, a narrower one dives at the line that is a link
    assert line_blocks.main_text(page(menu, body, far), window=12) == text + " Imprint"
    assert line_blocks.main_text(page(menu, body, far), window=1) == f"{ARTICLE} Short. Another {ARTICLE}"
    assert line_blocks.main_text(page(menu, body, far), surge=len(ARTICLE) * 3) == text  # the heaviest window is the level then
    assert line_blocks.main_text(page("<p>Hi.</p>")) == "Hi."


def test_line_blocks_on_pages_that_mark_an_article():
    tail = "<div class=ad>" + "<p>buy</p>" * 6 + "</div><p>End.</p>"
    html = page("<nav><a href=/>home</a></nav><div>Loose words</div>", f"<article><h1>Head</h1><p>{ARTICLE}<p>It is &lt;short&gt;&nbsp;&amp;\n\n done.", tail, "</article><div>Imprint 2020</div>")
    text = f"Head {ARTICLE} It is <short> & done."
    assert line_blocks.main_text(html) == text  # the tail after a long advert does not surge
    assert line_blocks.main_text(html, window=20) == text + " End."
    assert line_blocks.main_text(html, surge=10) == text + " End."
    # an element that holds the article is never set aside
    for name in ("with-sidebar", "sidebar", "has-comments comments"):
        assert line_blocks.main_text(page(f"<div class='{name}'><article><p>{ARTICLE}</p><section class=comments><p>me too</p></section></article></div>")) == ARTICLE
    assert line_blocks.main_text(page(f"<article><p class=ad>advert<p>{ARTICLE}</article>")) == ARTICLE


def test_line_blocks_cases(spark):
    long = "word " * 200_000
    rows = [(1, "u", page(f"<article><p>{ARTICLE}</p></article>")), (1, "u", page(f"<article><p>{ARTICLE}</p></article>")), (2, None, None), (3, "v", ""), (4, "w", page("<script>x</script>")), (5, "x", page(f"<p>{long}</p>")), (None, "y", "<p>open <b>and broken")]
    pages = spark.createDataFrame([(*r, "t", 5) for r in rows], "page_id bigint, url string, html string, text string, n_chars int")
    got = sorted(((r.page_id or 0, r.url, r.text, r.n_chars) for r in line_blocks.extract(pages).collect()), key=str)
    want = [ARTICLE, ARTICLE, "", "", "", long.strip(), "open and broken"]
    assert got == sorted(((i or 0, u, t, len(t)) for (i, u, _), t in zip(rows, want, strict=True)), key=str)
