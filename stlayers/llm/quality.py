"""Quality rules with host verdicts. Native DataFrame code.

Each document is measured once, in its own row; the measures (not the texts) are written down, failures are
summed by host, a beta prior is fitted to the hosts' rates by moments, and a host whose shrunken rate passes
the limit loses its documents. In op10_quality_rules hosts of every size are judged, small ones by the prior alone;
host_verdicts and quality_report have a parameter, min_docs, below which a host gets no verdict (20 unless given).
The host table joins back as an equi-join that AQE may broadcast or split.

Defined cases: null or empty text has no words and fails the word minimum; a null host gets no verdict; hosts
whose rates do not vary give no prior and no verdict; repeated rows count as often as they appear; an empty
table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE_CHARS, durable, lines_of, table, words_of

SYMBOLS = "#*$%&|<>"
MIN_WORDS, MAX_REPEAT_PERCENT, RUN = 10, 20, 5
HOST_LIMIT, HOST_MIN_DOCS = 0.6, 20


def _repeated_words(hashes: Column) -> Column:
    """How many words stand in a five-word window that occurs twice or more.

    Windows become (hash, position) pairs in one sorted array; equal neighbours mark both positions. Texts
    whose windows are all distinct, the usual case, stop at a set-based count.
    """
    windows = F.transform(
        F.sequence(F.lit(0), F.size(hashes) - RUN),
        lambda i: F.xxhash64(*[F.get(hashes, i + j) for j in range(RUN)]),
    )
    return F.when(F.size(hashes) < RUN + 1, F.array().cast("array<bigint>")).otherwise(windows)


def measures(docs: DataFrame, host: Column) -> DataFrame:
    """(doc_id, host, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    blank = "[" + r"\x20\x09-\x0D" + "]"
    base = docs.select(
        F.col("doc_id"), host.alias("host"), text.alias("text"),
        F.transform(words_of(F.col("text")), lambda w: F.xxhash64(w)).alias("hashes"),
    )
    base = base.withColumn("windows", _repeated_words(F.col("hashes")))
    clean = F.size(F.array_distinct("windows")) == F.size("windows")
    ordered = F.array_sort(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    base = base.withColumn("ordered", F.when(clean, F.lit(None)).otherwise(ordered))
    twice = F.transform(
        "ordered",
        lambda x, k: F.when(
            (F.get(F.col("ordered"), k - 1)["h"] == x["h"]) | (F.get(F.col("ordered"), k + 1)["h"] == x["h"]), x["i"]
        ),
    )
    base = base.withColumn("marked", F.array_sort(F.array_compact(twice)))
    covered = F.aggregate(
        F.col("marked"),
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(-RUN).alias("last")),
        lambda a, p: F.struct((a["n"] + F.least(F.lit(RUN), p - a["last"])).alias("n"), p.alias("last")),
        lambda a: a["n"],
    )
    filled = F.filter(lines_of(text), lambda line: F.length(F.translate(line, SPACE_CHARS, "")) > 0)
    return base.withColumn("filled", filled).select(
        "doc_id", "host",
        F.size("hashes").cast("long").alias("n_words"),
        F.length(F.translate(text, SPACE_CHARS, "")).cast("long").alias("word_chars"),
        (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("filled") - F.size(F.array_distinct("filled"))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
    ).withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words")))


def host_verdicts(measured: DataFrame, limit: float = HOST_LIMIT, min_docs: int = HOST_MIN_DOCS) -> DataFrame:
    """(host, n_docs, n_failed, shrunken rate, host_failed) by a beta prior fitted to all hosts."""
    hosts = measured.where(F.col("host").isNotNull()).groupBy("host").agg(
        F.count(F.lit(1)).alias("n_docs"), F.sum(F.col("base_failed").cast("long")).alias("n_failed")
    )
    rate = F.col("n_failed") / F.col("n_docs")
    prior = hosts.agg(F.avg(rate).alias("mean"), F.var_pop(rate).alias("spread"))
    strength = F.greatest(F.lit(1.0), F.least(F.lit(1e6), F.col("mean") * (1 - F.col("mean")) / F.col("spread") - 1))
    fitted = prior.select("mean", F.when(F.col("spread") > 0, strength).alias("strength")).first()  # one row
    mean, weight = F.lit(fitted["mean"]).cast("double"), F.lit(fitted["strength"]).cast("double")
    shrunk = (F.col("n_failed") + mean * weight) / (F.col("n_docs") + weight)
    return hosts.select(
        "host", "n_docs", "n_failed", shrunk.alias("host_rate"),
        F.coalesce((F.col("n_docs") >= min_docs) & (shrunk >= limit), F.lit(False)).alias("host_failed"),
    )


def quality_report(docs: DataFrame, host: Column, limit: float = HOST_LIMIT, min_docs: int = HOST_MIN_DOCS) -> DataFrame:
    measured = durable(measures(docs, host), "measures")
    verdicts = host_verdicts(measured, limit, min_docs).select("host", "host_rate", "host_failed")
    return measured.join(verdicts, "host", "left").withColumn(
        "kept", ~F.col("base_failed") & ~F.coalesce(F.col("host_failed"), F.lit(False))
    )


def url_host(url: Column) -> Column:
    """The lower-case host of a web address, for tables such as pages; null for null or malformed addresses."""
    return F.lower(F.try_parse_url(url, F.lit("HOST")))


def quality_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rules on whole pages, with the verdicts of their hosts: a table whose hosts differ in size and in quality."""
    pages = table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.col("html").alias("text"), "url")
    return quality_report(pages, url_host(F.col("url")), min_docs=1).select(
        F.col("doc_id").alias("page_id"), "host", "n_words", "n_repeat_words", "base_failed", F.coalesce("host_failed", F.lit(False)).alias("host_failed"), "kept")


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", F.col("source").alias("_q_host"))
    return quality_report(docs, F.col("_q_host"), min_docs=1).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )


def _sql(source: str, columns: str) -> str:
    """source gives doc_id, host and text."""
    return rf"""
WITH d AS (SELECT doc_id, host, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM ({source})),
n AS (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 1))) AS i FROM d),
win AS (SELECT doc_id, i, w[i:i+4] AS five FROM n),
rep AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, five) AS c FROM win),
cov AS (SELECT doc_id, count(DISTINCT p) AS n_repeat_words FROM (SELECT doc_id, unnest(range(i, i + 5)) AS p FROM rep WHERE c > 1) GROUP BY doc_id),
ln AS (SELECT doc_id, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS f FROM d),
m AS (SELECT d.doc_id, host, CAST(len(w) AS BIGINT) AS n_words,
        CAST(length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars,
        CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
        CAST(len(f) - len(list_distinct(f)) AS BIGINT) AS n_dup_lines,
        CAST(coalesce(n_repeat_words, 0) AS BIGINT) AS n_repeat_words
      FROM d JOIN ln USING (doc_id) LEFT JOIN cov USING (doc_id)),
b AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m),
h AS (SELECT host, count(*) AS n, count(*) FILTER (WHERE base_failed) AS f FROM b WHERE host IS NOT NULL GROUP BY host),
p AS (SELECT avg(f / n) AS mean, var_pop(f / n) AS spread FROM h),
s AS (SELECT mean, CASE WHEN spread > 0 THEN greatest(1.0, least(1e6, mean * (1 - mean) / spread - 1)) END AS k FROM p),
v AS (SELECT host, coalesce((f + mean * k) / (n + k) >= 0.6, false) AS bad FROM h, s)
SELECT {columns} FROM b LEFT JOIN v ON b.host = v.host"""


KEPT = "base_failed, NOT base_failed AND NOT coalesce(bad, false) AS kept"
ORACLE = {
    "op10_quality_rules": _sql("SELECT doc_id, source AS host, text FROM documents", f"doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, {KEPT}"),
    "quality_of_pages": _sql("SELECT page_id AS doc_id, lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:@]+)', 1)) AS host, html AS text FROM pages",
                             f"doc_id AS page_id, b.host, n_words, n_repeat_words, coalesce(bad, false) AS host_failed, {KEPT}"),
}
QUERIES = {"op10_quality_rules": op10_quality_rules, "quality_of_pages": quality_of_pages}
