"""Line dedup by distinct-site spread, with DataFrame functions alone.

Each line has a small HyperLogLog sketch of the sites that show it; partial
sketches merge in the aggregation by line hash.  A line far above the
threshold is boilerplate, one far below is not; for those in between the
sites are counted exactly.  Every occurrence of a boilerplate line goes except
the first (lowest document id, then position), so no content is lost.

Lines are compared without blanks at both ends; empty lines always stay.
Defined results: a null text stays null (no lines); a null site counts as no
site; documents with equal ids and texts lose the same lines; an empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

#: Error of the sketches: 32 registers, 32 bytes a line.
RSD = 0.2
#: Estimates from threshold / NEAR to threshold * NEAR are counted exactly.
NEAR = 2.0
#: Parts that the occurrences of one line are dealt into when they meet the boilerplate lines, each of which has ``threshold``
#: occurrences or more, so their copies stay fewer than these.  Parts that are large nevertheless are split by adaptive execution.
SALT = 8
_BLANKS = " \t\r"


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def _occurrences(docs: DataFrame, key: str, text: str, site: str) -> DataFrame:
    """One row a non-empty line of a document: row key, place, site, hash of the trimmed line."""
    own = docs.select(F.col(key).alias("d"), F.xxhash64(F.col(text)).alias("t"), F.col(site).cast("string").alias("site"), _lines(F.col(text)).alias("l"))
    each = own.select("d", "t", "site", F.posexplode("l").alias("pos", "line")).withColumn("line", F.btrim("line", F.lit(_BLANKS)))
    return each.filter("line <> ''").select("d", "t", "pos", "site", F.xxhash64("line").alias("h"))


def spread_lines(docs: DataFrame, threshold: int = 10, key: str = "doc_id", text: str = "text", site: str = "source") -> DataFrame:
    """Hashes of lines on at least ``threshold`` distinct sites, and where each stands first: h, first."""
    seen = _occurrences(docs, key, text, site)
    sketched = seen.groupBy("h").agg(F.approx_count_distinct("site", RSD).alias("about"), F.min(F.struct("d", "t", "pos")).alias("first")).filter(F.col("about") >= threshold / NEAR)
    near = sketched.filter(F.col("about") < threshold * NEAR)
    # (line, site) pairs are made distinct before they meet the lines, so a hot line is at most as often there as it has sites
    exact = seen.filter("site is not null").select("h", "site").distinct().join(near.select("h"), "h", "left_semi").groupBy("h").count()
    sure = sketched.filter(F.col("about") >= threshold * NEAR).select("h", "first")
    return sure.unionByName(near.join(exact.filter(F.col("count") >= threshold), "h", "left_semi").select("h", "first"))


def remove_spread_lines(docs: DataFrame, threshold: int = 10, key: str = "doc_id", text: str = "text", site: str = "source") -> DataFrame:
    """All columns of ``docs`` with the text cleaned, and __n_lines, __n_removed."""
    # a boilerplate line may be on a third of all lines: each of its occurrences meets one of SALT copies of it
    spread = spread_lines(docs, threshold, key, text, site).withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    salted = _occurrences(docs, key, text, site).withColumn("s", F.pmod(F.xxhash64("d", "t", "pos"), F.lit(SALT)).cast("int"))
    hits = salted.join(spread, ["h", "s"]).filter(~F.struct("d", "t", "pos").eqNullSafe(F.col("first")))
    gone = hits.groupBy("d", "t").agg(F.collect_set("pos").alias("__gone"))
    found = docs.withColumn("__t", F.xxhash64(F.col(text))).alias("a").join(gone.alias("b"), F.col(f"a.{key}").eqNullSafe(F.col("b.d")) & (F.col("__t") == F.col("b.t")), "left")
    lines = _lines(F.col(f"a.{text}"))
    clean = F.when(F.col("__gone").isNull(), F.col(f"a.{text}")).otherwise(F.array_join(F.filter(lines, lambda _, i: ~F.array_contains("__gone", i)), "\n"))
    kept = [(clean if c == text else F.col(f"a.{c}")).alias(c) for c in docs.columns]
    return found.select(*kept, F.coalesce(F.when(F.col(f"a.{text}").isNull(), 0).otherwise(F.size(lines)), F.lit(0)).cast("long").alias("__n_lines"), F.coalesce(F.size("__gone"), F.lit(0)).cast("long").alias("__n_removed"))


def clean(docs: DataFrame, threshold: int = 10, key: str = "doc_id", text: str = "text", site: str = "source") -> DataFrame:
    """Per document: key, n_lines, n_removed, clean_text."""
    out = remove_spread_lines(docs.select(key, text, site), threshold, key, text, site)
    return out.select(key, F.col("__n_lines").alias("n_lines"), F.greatest("__n_removed", F.lit(0)).alias("n_removed"), F.col(text).alias("clean_text"))


#: The same by exact counts, for DuckDB.
SQL = r"""
WITH lines AS (
  SELECT d.doc_id, d.source, u.pos, u.line, trim(u.line, chr(32) || chr(9) || chr(13)) AS t
  FROM documents d, LATERAL (SELECT unnest(string_split(d.text, chr(10))) AS line, generate_subscripts(string_split(d.text, chr(10)), 1) AS pos) u),
spread AS (
  SELECT t, min(doc_id * 1000000 + pos) AS first FROM lines WHERE t <> '' GROUP BY t HAVING count(DISTINCT source) >= 10),
marked AS (
  SELECT l.*, s.t IS NOT NULL AND l.doc_id * 1000000 + l.pos <> s.first AS gone FROM lines l LEFT JOIN spread s ON l.t = s.t)
SELECT doc_id, count(*) AS n_lines, CAST(sum(CASE WHEN gone THEN 1 ELSE 0 END) AS BIGINT) AS n_removed,
  coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '') AS clean_text
FROM marked GROUP BY doc_id
"""
