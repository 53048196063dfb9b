"""One query for each operator of this package, over its whole table with production parameters, and SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import bottom_k, bpe_backtrack, line_blocks, mixing, neighbour_vote, parity_join, redirects, subword_lattice, telephony, token_files
from .shared import table


def vocabulary_path(name: str) -> str:
    from cmpjoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: The rules that op2 judges by.
RULES = [redirects.Rule("com/", True), redirects.Rule("example.com/en/", False), redirects.Rule("www.example.com/en/", True), redirects.Rule("net/es/", False), redirects.Rule("net/fr/", False)]


def op1_subword_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subword_lattice.score(table(spark, sf_dir, "documents"), vocabulary_path("piece_bpe_32k.model"))


def op2_redirect_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return redirects.judge(table(spark, sf_dir, "pages"), RULES).select("page_id", "host", "path", "rule", "verdict")


def op3_line_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_blocks.extract(table(spark, sf_dir, "pages"))


def op4_telephony_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return telephony.media_digest(table(spark, sf_dir, "documents"))


def op5_bpe_backtracking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_backtrack.encode_decode(table(spark, sf_dir, "documents"), vocabulary_path("word_bpe_49k.json"))


def op6_entropy_balancing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op7_bottom_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bottom_k.neighbour_likeness(table(spark, sf_dir, "documents"))


def op8_neighbour_vote(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbour_vote.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_parity_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return parity_join.jaccard_components(table(spark, sf_dir, "documents"))


def op10_arrow_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    files = token_files.write_token_files(docs, vocabulary_path("byte_bpe_50k.json"))
    return token_files.read_documents(spark, files, docs.schema["doc_id"].dataType.simpleString())


def queries() -> dict:
    return {f.__name__: f for f in (op1_subword_lattice, op2_redirect_rules, op3_line_blocks, op4_telephony_audio, op5_bpe_backtracking, op6_entropy_balancing, op7_bottom_k, op8_neighbour_vote, op9_parity_join, op10_arrow_token_files)}


#: Links by counting common shingles of all pairs that have any, components by following them.
OP9_SQL = r"""with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws from documents),
s as (select distinct doc_id, unnest(case when len(ws) = 0 then [] when len(ws) < 5 then [array_to_string(ws, ' ')] else [array_to_string(ws[i:i + 4], ' ') for i in range(1, len(ws) - 3)] end) as shingle from w),
n as (select doc_id, count(*) as n from s group by doc_id),
p as (select a.doc_id as x, b.doc_id as y, count(*) as c from s a join s b on a.shingle = b.shingle and a.doc_id <> b.doc_id group by a.doc_id, b.doc_id),
l as (select x, y from p join n nx on nx.doc_id = x join n ny on ny.doc_id = y where 100 * c >= 80 * (nx.n + ny.n - c)),
r as (select doc_id as node, doc_id as seen from documents union select r.node, l.y from r join l on l.x = r.seen)
select d.doc_id, coalesce(n.n, 0) as n_shingles, c.component_id from documents d left join n on n.doc_id = d.doc_id join (select node, min(seen) as component_id from r group by node) c on c.node = d.doc_id"""


def oracle_sql() -> dict[str, str]:
    """SQL says op9 whole; the others need digests, lattices, encoders or models that it has no words for."""
    return {"op9_parity_join": OP9_SQL}
