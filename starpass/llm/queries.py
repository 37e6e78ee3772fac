"""The operators of this subpackage applied to whole tables, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from starpass.llm import embedding_dedup, licences, line_dedup, mixing, packing, preferences, quality, simhash, token_counts, token_files
from starpass.llm.tokens import tokenizer_path

VOCABULARY = "byte_bpe_50k.json"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_min_cost_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that a mixture of all sources takes from each document."""
    return mixing.mix_single(documents(spark, sf_dir))


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Simple-8b token files of all documents, written and read back."""
    return token_files.token_digests(documents(spark, sf_dir), tokenizer_path(VOCABULARY))


def op3_simhash_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of all documents whose fingerprints differ in two bits or fewer."""
    return simhash.near_duplicates(documents(spark, sf_dir), width=3, radius=2)


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document by the compiled transducer."""
    return token_counts.count_tokens(documents(spark, sf_dir), tokenizer_path(VOCABULARY))


def op5_cuckoo_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without lines of at least 20 characters that three documents or more hold."""
    return line_dedup.drop_repeated_lines(documents(spark, sf_dir))


def op6_hyperplane_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links and components of all embeddings at a cosine of 0.95 or more."""
    return embedding_dedup.near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


def op7_preference_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prompt and masked completions of all pairs of neighbouring conversations."""
    return preferences.adjacent_pairs(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def op8_power_of_two_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Binary-length pieces of all documents."""
    return packing.pack_documents(documents(spark, sf_dir), tokenizer_path(VOCABULARY))


def op9_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence families of all documents' paragraphs."""
    return licences.licence_rows(documents(spark, sf_dir))


def op10_ngram_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base rules and calibrated n-gram classifier, fitted on the labels, over all documents."""
    docs = documents(spark, sf_dir)
    return quality.judge(docs, quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_min_cost_mixture, op2_token_files, op3_simhash_near_duplicates, op4_token_counts, op5_cuckoo_line_dedup, op6_hyperplane_embedding_dedup, op7_preference_pairs, op8_power_of_two_packing, op9_licence_scan, op10_ngram_quality)}

CLEAN_LINES_SQL = """
with lines as (
  select doc_id, unnest(string_split(coalesce(text, ''), chr(10))) as line,
    generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) as pos
  from documents),
keyed as (
  select *, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as key from lines),
held as (
  select key, max(doc_id) as last_doc from keyed where length(key) >= 20 group by key having count(distinct doc_id) >= 3)
select k.doc_id, k.pos, k.line, h.key is not null and k.doc_id <> h.last_doc as dropped from keyed k left join held h on k.key = h.key
"""

ORACLES: dict[str, str] = {
    "op5_cuckoo_line_dedup": f"""
select doc_id, count(*) as n_lines, count(*) filter (where dropped) as n_dropped,
  sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not dropped), '')) as kept_sha256
from ({CLEAN_LINES_SQL}) group by doc_id""",
    "op7_preference_pairs": """
with turns as (
  select conv_id // 2 as pair_id, conv_id % 2 as side, coalesce(role, '') as role, coalesce(text, '') as text,
    row_number() over (partition by conv_id order by turn, coalesce(role, ''), coalesce(text, '')) as k
  from conversations where conv_id is not null),
both_sides as (select pair_id from turns group by pair_id having count(distinct side) = 2),
differ as (
  select pair_id, min(k) as first_k
  from (select coalesce(c.pair_id, r.pair_id) as pair_id, coalesce(c.k, r.k) as k
    from (select * from turns where side = 0) c full join (select * from turns where side = 1) r on c.pair_id = r.pair_id and c.k = r.k
    where c.k is null or r.k is null or c.role <> r.role or c.text <> r.text)
  group by pair_id),
lengths as (select pair_id, min(n) as least from (select pair_id, side, count(*) as n from turns group by pair_id, side) group by pair_id),
cut as (select b.pair_id, coalesce(d.first_k - 1, l.least) as p from both_sides b join lengths l using (pair_id) left join differ d using (pair_id)),
shown as (
  select t.pair_id, t.side, t.k, t.role, t.text, c.p, '<' || role || '>' || chr(10) || text || chr(10) as body,
    sum(case when t.k > c.p then length(role) + length(text) + 4 else 0 end) over (partition by t.pair_id, t.side order by t.k) as upto
  from turns t join cut c using (pair_id))
select pair_id, cast(any_value(p) as integer) as prompt_turns,
  coalesce(string_agg(body, '' order by k) filter (where side = 0 and k <= p), '') as prompt,
  coalesce(string_agg(body, '' order by k) filter (where side = 0 and k > p), '') as chosen,
  coalesce(string_agg((upto - length(text) - 1)::varchar || '-' || upto::varchar, ' ' order by k) filter (where side = 0 and k > p and role = 'assistant'), '') as chosen_spans,
  coalesce(string_agg(body, '' order by k) filter (where side = 1 and k > p), '') as rejected,
  coalesce(string_agg((upto - length(text) - 1)::varchar || '-' || upto::varchar, ' ' order by k) filter (where side = 1 and k > p and role = 'assistant'), '') as rejected_spans
from shown group by pair_id""",
}
