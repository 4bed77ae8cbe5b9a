"""The queries of the text operators, each over its whole table, and their SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ecoroute.llm.common import ship


def _docs(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*(columns or ("doc_id", "text")))


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import line_dedup as o

    docs = _docs(spark, sf_dir)
    runs = o.LineRuns(spark)
    runs.load(docs)
    return o.strip(docs, runs.frequent(10)).select(
        "doc_id",
        F.col("_ld_n_lines").alias("n_lines"),
        F.col("_ld_n_dropped").alias("n_dropped"),
        F.sha2("_ld_text", 256).alias("kept_sha256"),
    )


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import quality_classifier as o
    from ecoroute.llm.lm import remainder

    docs, labels = _docs(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = o.fit(docs, labels.where(remainder(5) != 0))
    return o.score(docs, model).select(
        "doc_id", (remainder(5) == 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted")
    )


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute import _tokenizer_assets as known

    from ecoroute.llm import bpe

    found = bpe.count_tokens(_docs(spark, sf_dir), known.path("byte_bpe_50k.json"), known.PATTERN)
    return found.withColumn("over_limit", F.col("n_tokens") > 512)


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import simhash

    found = simhash.link(_docs(spark, sf_dir))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import sharding

    found = sharding.shard_rows(_docs(spark, sf_dir), 8)
    return found.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op6_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import lm

    docs = _docs(spark, sf_dir)
    model = lm.train(docs.where(lm.remainder(7) != 2))
    return lm.score(docs, model).select(
        "doc_id",
        (lm.remainder(7) == 2).alias("held_out"),
        "n_tokens",
        "n_known",
        F.lit(model.n_tokens).cast("long").alias("train_tokens"),
        "base_score",
        "score",
    )


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute import _tokenizer_assets as known

    from ecoroute.llm import bpe

    return bpe.encode(_docs(spark, sf_dir), known.path("byte_bpe_50k.tiktoken"), known.PATTERN).drop("ids")


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import quality_rules as q

    docs = _docs(spark, sf_dir)
    rules = q.learn(q.labelled_statistics(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return q.statistics(docs).select(
        "doc_id", *q.COUNTS[:5], q.base_failed().alias("base_failed"), q.verdict(rules).alias("kept")
    )


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import substring_dedup

    return substring_dedup.strip_repeats(_docs(spark, sf_dir)).drop("text")


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ecoroute.llm import decontaminate as o

    found = o.scan(_docs(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select(
        "doc_id",
        F.col("_dc_words").alias("n_words"),
        F.col("_dc_n_hit").alias("n_hit"),
        F.size("_dc_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("_dc_items", ","), 256).alias("items_sha256"),
        (F.col("_dc_n_hit") > 0).alias("contaminated"),
    )


QUERIES = {f.__name__: f for f in (op1_line_dedup, op2_quality_classifier, op3_token_counts, op4_simhash, op5_sharding, op6_lm_scoring, op7_byte_bpe, op8_quality_rules, op9_substring_dedup, op10_decontamination)}

#: Fixed value: the white space of the contracts, as DuckDB writes it.
_WS = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"

_OP1 = f"""
with lines as (
  select doc_id, i, line, translate(trim(line, {_WS}), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k
  from (select doc_id, unnest(string_split(coalesce(text, ''), chr(10))) as line,
               generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) as i from documents)),
often as (select k from lines where k <> '' group by k having count(distinct doc_id) >= 10)
select doc_id, count(*) as n_lines, count(*) filter (where k in (select k from often)) as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by i) filter (where k not in (select k from often)), '')) as kept_sha256
from lines group by doc_id
"""

_OP10 = r"""
with dw as (
  select doc_id, unnest(w) as w, generate_subscripts(w, 1) as i, len(w) as n from (
    select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
           '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from documents)),
items as (
  select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
           '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from benchmark),
iw as (
  select distinct item_id, least(len(w), 10) as n, array_to_string(w[s : s + least(len(w), 10) - 1], ' ') as g
  from (select item_id, w, unnest(range(1, greatest(len(w) - 10, 0) + 2)) as s from items where len(w) > 0)),
docs as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
           '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from documents),
spans as (
  select doc_id, item_id, s, x.n from (
    select doc_id, s, k.n as n, array_to_string(w[s : s + k.n - 1], ' ') as g
    from (select doc_id, w, unnest(range(1, len(w) + 1)) as s from docs) t, (select distinct n from iw) k
    where s + k.n - 1 <= len(w)) x join iw on x.g = iw.g and x.n = iw.n),
hit as (select distinct doc_id, unnest(range(s, s + n)) as i from spans),
hits as (select doc_id, count(*) as n_hit from hit group by doc_id),
found as (select doc_id, count(*) as n_items, string_agg(item_id, ',' order by item_id) as ids
          from (select distinct doc_id, cast(item_id as varchar) as item_id from spans) group by doc_id)
select d.doc_id, cast(len(d.w) as bigint) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items,
       sha256(coalesce(ids, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from docs d left join hits h on d.doc_id = h.doc_id left join found f on d.doc_id = f.doc_id
"""

_OP9 = r"""
with docs as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents),
win as (select doc_id, s, array_to_string(w[s : s + 12], ' ') as g
        from (select doc_id, w, unnest(range(1, len(w) - 11)) as s from docs where len(w) >= 13)),
first as (select g, min(doc_id) as lowest from win group by g),
gone as (select distinct doc_id, unnest(range(s, s + 13)) as i from win join first using (g) where lowest < doc_id),
words as (select doc_id, unnest(w) as w, generate_subscripts(w, 1) as i from docs),
kept as (select w.doc_id, string_agg(w.w, ' ' order by w.i) as t, count(*) as n
         from words w left join gone g on w.doc_id = g.doc_id and w.i = g.i where g.i is null group by w.doc_id)
select d.doc_id, cast(len(d.w) as bigint) as n_words, cast(len(d.w) - coalesce(k.n, 0) as bigint) as n_removed,
       sha256(coalesce(k.t, '')) as kept_sha256
from docs d left join kept k on d.doc_id = k.doc_id
"""

ORACLES: dict[str, str] = {"op1_line_dedup": _OP1, "op9_substring_dedup": _OP9, "op10_decontamination": _OP10}
