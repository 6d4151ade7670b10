"""Line dedup: lines that many documents hold stay in one of them only. Native DataFrame code.

Lines are exploded with their position, reduced to a 128-bit hash of their normalised key, counted by
distinct documents per hash, and the positions to drop are gathered per document. Texts cross the network
once, for the last join; hashes and positions are all that the counting moves. A key that a third of all
documents hold is counted by (hash, doc_id) first, so that no task sees all its rows, and the join back to
positions is a plain equi-join that AQE may split.

Defined cases: null or empty text is one empty line and stays; a null doc_id counts for no key and loses no
line; rows that repeat a doc_id with the same text are treated alike, each row being returned; an empty table
gives an empty result; other columns pass through, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE_CHARS, ascii_lower, durable, lines_of, table


def _keyed(docs: DataFrame, min_chars: int) -> DataFrame:
    """A row for each line long enough to count: (doc, body, pos, h1, h2)."""
    lines = docs.where(F.col("doc_id").isNotNull()).select(
        F.col("doc_id").alias("doc"), F.xxhash64("text").alias("body"), F.posexplode(lines_of(F.col("text"))).alias("pos", "line")
    )
    keys = lines.select("doc", "body", "pos", ascii_lower(F.btrim("line", F.lit(SPACE_CHARS))).alias("key"))
    return keys.where(F.char_length("key") >= min_chars).select(
        "doc", "body", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(0x5EED), F.col("key")).alias("h2")
    )


def _dropped(docs: DataFrame, min_docs: int, min_chars: int) -> DataFrame:
    """(doc, body, gone): the positions that each document loses."""
    keyed = _keyed(docs, min_chars)
    shared = durable(
        keyed.select("h1", "h2", "doc").distinct()
        .groupBy("h1", "h2").agg(F.count("doc").alias("n"), F.max("doc").alias("keeper"))
        .where(F.col("n") >= min_docs).select("h1", "h2", "keeper"), "lines"
    )  # written down, so that both sides of the join are plain shuffles and a hot line can be split
    return (
        keyed.join(shared, ["h1", "h2"]).where(F.col("doc") != F.col("keeper"))
        .groupBy("doc", "body").agg(F.collect_set("pos").alias("gone"))
    )


def _marked(docs: DataFrame, min_docs: int, min_chars: int) -> DataFrame:
    """(row, kept, n_lines, n_dropped): docs' columns travel as one struct, so that no name of theirs can clash."""
    gone = _dropped(docs, min_docs, min_chars)
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").alias("id"), F.xxhash64("text").alias("hash"))
    joined = rows.join(gone, (F.col("id") == F.col("doc")) & (F.col("hash") == F.col("body")), "left").select("row", "gone")
    text = F.col("row")["text"]
    joined = joined.withColumn("lines", lines_of(text))
    stay = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("gone"))
    kept = F.when(F.col("gone").isNull(), F.coalesce(text, F.lit(""))).otherwise(F.array_join(F.transform(stay, lambda p: F.get(F.col("lines"), p)), "\n"))
    return joined.select("row", kept.alias("kept"), F.size("lines").cast("long").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_dropped"))


def dedup_lines(docs: DataFrame, min_docs: int = 3, min_chars: int = 20) -> DataFrame:
    """docs with the dropped lines gone from text; a null text stays null."""
    marked = _marked(docs, min_docs, min_chars)
    row = F.col("row")
    text = F.when(row["text"].isNotNull(), F.col("kept"))
    return marked.select(*[text.alias(c) if c == "text" else row[c].alias(c) for c in docs.columns])


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return _marked(docs, 3, 20).select(
        F.col("row")["doc_id"].alias("doc_id"), "n_lines", "n_dropped", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


ORACLE = {
    "op1_line_dedup": r"""
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                          'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
s AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
m AS (SELECT k.doc_id, pos, line, s.key IS NOT NULL AND k.doc_id <> keeper AS gone FROM k LEFT JOIN s ON k.key = s.key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id""",
}
QUERIES = {"op1_line_dedup": op1_line_dedup}
