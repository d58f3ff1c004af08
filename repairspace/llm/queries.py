"""The queries of this subpackage and, where SQL can express them, their oracles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read


def op10_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .suffix_array import remove_repeats

    found = remove_repeats(read(spark, sf_dir, "documents").select("doc_id", "text"), min_len=400)
    return found.select("row.doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"), F.col("kept_text").alias("text"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import fit, held_out

    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(docs, read(spark, sf_dir, "labels"))
    scored = model.score(docs).select(F.col("row.doc_id").alias("doc_id"), "score")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op7_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_dedup import remove_repeated_units

    found = remove_repeated_units(read(spark, sf_dir, "documents").select("doc_id", "text"))
    chars = F.aggregate("removed", F.lit(0).cast("long"), lambda a, r: a + r["end"] - r["start"])
    places = F.array_join(F.transform("removed", lambda r: F.concat_ws(":", r["unit"], r["start"], r["end"], r["keeper"])), ",")
    return found.select("row.doc_id", F.col("kept").alias("text"), "n_units", F.size("removed").cast("long").alias("n_removed"), chars.alias("removed_chars"), places.alias("removed"))


def document_path() -> Column:
    """A place for each document in a tree of sources: every fifth document is a licence file of its directory, every other one lies deeper."""
    own = F.col("doc_id").cast("string")
    name = F.when(F.col("doc_id") % 5 == 0, F.concat(F.lit("LICENSE-"), own)).when(F.col("doc_id") % 2 == 0, F.concat(F.lit("texts/"), own, F.lit(".txt"))).otherwise(F.concat(own, F.lit(".txt")))
    levels = [F.coalesce("source", F.lit("none")), F.floor(F.col("doc_id") / 1000).cast("string"), F.floor(F.col("doc_id") / 100).cast("string"), F.coalesce(name, F.lit("unnamed.txt"))]
    return F.concat_ws("/", *levels)


def op9_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licences import scan_licences

    files = read(spark, sf_dir, "documents").select("doc_id", "text", document_path().alias("path"))
    return scan_licences(files, id_col="doc_id")


def op8_chosen_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chosen_path import JoinShape, near_duplicates

    return near_duplicates(read(spark, sf_dir, "documents"), JoinShape(words=2, percent=80))


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .common import Scratch
    from .warc import read_archives, write_archives

    scratch = Scratch(spark, "archives")
    write_archives(read(spark, sf_dir, "pages"), scratch.path, least_bytes=0)
    page = lambda c: F.substring_index(c, ":", -1).try_cast("long")
    found = read_archives(spark, scratch.path, payload="response")
    return found.select(page("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", page("refers_to").alias("refers_to"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import find_leaks

    return find_leaks(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .common import Scratch
    from .sharding import ShardMap, first_map, rebalance, shard, sized, slot_totals

    docs = read(spark, sf_dir, "documents")
    maps = Scratch(spark, "shard-map").path
    totals, _ = slot_totals(sized(docs))
    first = first_map(totals, 24)
    first.save(spark, maps)
    # the edit for these bytes is the second version; records are placed by the newest one that is stored
    rebalance(first, totals).save(spark, maps)
    placed = shard(docs, plan=ShardMap.load(spark, maps))
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "vslot")


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from repairspace import _tokenizer_assets

    from .packing import PackShape, pack

    shape = PackShape(_tokenizer_assets.path("byte_bpe_50k.json"), length=2048, with_ids=False)
    return pack(read(spark, sf_dir, "documents"), shape).drop("ids")


def op4_va_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .va_file import top_k

    return top_k(read(spark, sf_dir, "embeddings"), k=5, every=50).drop("n_read")


QUERIES = {
    "op1_warc": op1_warc,
    "op2_decontaminate": op2_decontaminate,
    "op3_packing": op3_packing,
    "op4_va_file": op4_va_file,
    "op5_sharding": op5_sharding,
    "op6_quality": op6_quality,
    "op7_lines": op7_lines,
    "op8_chosen_path": op8_chosen_path,
    "op9_licences": op9_licences,
    "op10_suffix_array": op10_suffix_array,
}

ORACLES: dict[str, str] = {
    "op7_lines": """
WITH lines AS (
  SELECT d.doc_id, u.unit, u.line FROM documents d,
    LATERAL (SELECT unnest(string_split(coalesce(d.text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(d.text, ''), chr(10)), 1) - 1 AS unit) u
), plain AS (
  SELECT doc_id, unit, line, lower(trim(regexp_replace(line, '[ \t\r\f\v]+', ' ', 'g'), ' ')) AS p,
    CAST(sum(length(line) + 1) OVER (PARTITION BY doc_id ORDER BY unit) AS BIGINT) - length(line) - 1 AS start FROM lines
), ranked AS (
  SELECT *, row_number() OVER (PARTITION BY p ORDER BY doc_id, unit) AS place, first_value(doc_id) OVER (PARTITION BY p ORDER BY doc_id, unit) AS keeper FROM plain
), marked AS (SELECT *, p <> '' AND place > 1 AS gone FROM ranked)
SELECT doc_id, count(*) AS n_units, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_removed,
  CAST(coalesce(sum(length(line)) FILTER (WHERE gone), 0) AS BIGINT) AS removed_chars,
  coalesce(string_agg(unit || ':' || start || ':' || (start + length(line)) || ':' || keeper, ',' ORDER BY unit) FILTER (WHERE gone), '') AS removed,
  coalesce(string_agg(line, chr(10) ORDER BY unit) FILTER (WHERE NOT gone), '') AS text
FROM marked GROUP BY doc_id
""",
    "op4_va_file": """
WITH rows AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), scored AS (
  SELECT q.vec_id AS query_id, r.vec_id AS vec_id, CAST(list_inner_product(q.v, r.v) AS BIGINT) AS score
  FROM rows q JOIN rows r ON q.vec_id % 50 = 0 AND q.vec_id <> r.vec_id
), ranked AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 5
""",
}
