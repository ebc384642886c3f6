"""Line dedup: overlapping three-line windows, hashed; later occurrences of a window found before are removed.

A text is its \\n-split lines. A window is three consecutive lines with at least one word among them; its first
occurrence is the one with the smallest (doc_id, position) of all documents. Every line that another occurrence covers
goes; the rest are joined again. Texts of fewer than three lines have no window and stay as they are.

Nulls: a null text stays null, with no lines; rows with a null doc_id come first in the order. Rows with equal doc_ids
and different texts are ordered by a hash of their texts. Of rows with equal doc_ids and texts one counts as the first
(the least hash of all its columns; which, of rows equal in all, makes no difference), and the others lose every line
that a window covers. Texts of any length are taken whole. Extra columns are carried along. An empty table gives an
empty one.

Only DataFrame functions; what is shuffled per window is two hashes and a position, and texts move once, to be joined
with their own removed positions. First occurrences are found by an aggregate that adds up before it moves rows. The
join that gives each occurrence its window's first is a sort-merge join on plain exchanges, one row for a window on
the right: the occurrences of a window that a third of all documents have are split by adaptive execution.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from probagg.llm.common import BLANK, materialise

SPAN = 3


def _has_word(lines: Column, p: Column, span: int) -> Column:
    return F.exists(F.slice(lines, p + 1, span), lambda x: x.rlike(f"[^{BLANK}]"))


def _covered(starts: Column, span: int) -> Column:
    """Positions of the lines in the windows that begin at `starts`."""
    return F.array_distinct(F.flatten(F.transform(starts, lambda p: F.array(*[p + i for i in range(span)]))))


def dedup_lines(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", span: int = SPAN) -> DataFrame:
    """docs with `text` replaced, and with n_lines and n_removed (long) added (prefixed by _ld_ where those names are taken)."""
    taken = {c.lower() for c in docs.columns}
    n_lines, n_removed = (n if n not in taken else f"_ld_{n}" for n in ("n_lines", "n_removed"))
    lines = F.split(F.col("t"), "\n", -1)
    one = docs.select(F.col(doc_id).alias("d"), F.col(text).cast("string").alias("t")).select("d", F.xxhash64("t").alias("k"), lines.alias("l"))
    starts = F.sequence(F.lit(0), F.size("l") - span)
    at = lambda p: [F.get("l", p + i) for i in range(span)]
    windows = one.filter(F.size("l") >= span).select(
        "d", "k",
        F.transform(starts, lambda p: F.struct(p.alias("p"), F.xxhash64(*at(p)).alias("a"), F.xxhash64(F.lit(span), *at(p)).alias("b"), _has_word(F.col("l"), p, span).alias("w"))).alias("ws"),
    )
    stored = materialise(windows.select("d", "k", F.filter("ws", lambda w: w["w"]).alias("ws")))
    each = stored.select("d", "k", F.explode("ws").alias("w")).select("d", "k", F.col("w.p").alias("p"), F.col("w.a").alias("a"), F.col("w.b").alias("b"))
    first = each.groupBy("a", "b").agg(F.min(F.struct("d", "k", "p")).alias("f"), F.count(F.lit(1)).alias("c")).filter("c > 1").select("a", "b", "f")
    later = each.join(first, ["a", "b"]).filter(~F.struct("d", "k", "p").eqNullSafe(F.col("f")))
    gone = later.groupBy("d", "k").agg(F.collect_set("p").alias("ps"))
    # a row's key: its id (a null one apart) and its text's hash; equal rows are numbered
    key = lambda d: [F.coalesce(d, F.lit(0)), d.isNull()]
    covered = gone.select(*[c.alias(n) for c, n in zip(key(F.col("d").cast("long")), ("_ld_i", "_ld_z"), strict=True)], F.col("k").alias("_ld_k"), _covered(F.col("ps"), span).alias("_ld_gone"))
    i, z = key(F.col(doc_id).cast("long"))
    rows = docs.withColumns({"_ld_i": i, "_ld_z": z, "_ld_k": F.xxhash64(F.col(text).cast("string"))})
    same = ["_ld_i", "_ld_z", "_ld_k"]
    rows = rows.withColumn("_ld_n", F.row_number().over(Window.partitionBy(*same).orderBy(F.xxhash64(*docs.columns))))
    split = rows.join(covered, same, "left").withColumn("_ld_l", F.split(F.col(text).cast("string"), "\n", -1))
    whole = F.when(F.size("_ld_l") >= span, _covered(F.filter(F.sequence(F.lit(0), F.size("_ld_l") - span), lambda p: _has_word(F.col("_ld_l"), p, span)), span))
    split = split.withColumn("_ld_gone", F.when(F.col("_ld_n") > 1, whole).otherwise(F.col("_ld_gone")))
    kept = F.array_except(F.sequence(F.lit(0), F.size("_ld_l") - 1), F.col("_ld_gone"))
    new = F.when(F.col("_ld_gone").isNull(), F.col(text)).otherwise(F.array_join(F.transform(kept, lambda i: F.get("_ld_l", i)), "\n"))
    return split.select(
        *[new.alias(text) if c == text else F.col(c) for c in docs.columns],
        F.when(F.col(text).isNull(), F.lit(0)).otherwise(F.size("_ld_l")).cast("long").alias(n_lines),
        F.coalesce(F.size("_ld_gone"), F.lit(0)).cast("long").alias(n_removed),
    )


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup_lines(docs)


ORACLE = """
WITH l AS (SELECT doc_id, text, string_split(text, chr(10)) AS ls FROM documents),
w AS (SELECT doc_id, i AS p, ls[i + 1] || chr(10) || ls[i + 2] || chr(10) || ls[i + 3] AS k
      FROM (SELECT doc_id, ls, unnest(range(0, len(ls) - 2)) AS i FROM l WHERE len(ls) >= 3)),
v AS (SELECT * FROM w WHERE regexp_matches(k, '[^\\x20\\x09-\\x0D]')),
r AS (SELECT doc_id, p, row_number() OVER (PARTITION BY k ORDER BY doc_id, p) AS n FROM v),
gone AS (SELECT DISTINCT doc_id, p + j AS p FROM (SELECT doc_id, p, unnest([0, 1, 2]) AS j FROM r WHERE n > 1)),
each AS (SELECT doc_id, i AS p, ls[i + 1] AS line FROM (SELECT doc_id, ls, unnest(range(0, len(ls))) AS i FROM l)),
cut AS (SELECT e.doc_id, string_agg(CASE WHEN g.p IS NULL THEN line END, chr(10) ORDER BY e.p) AS t,
               count(*) AS n, count(g.p) AS x
        FROM each e LEFT JOIN gone g ON e.doc_id = g.doc_id AND e.p = g.p GROUP BY e.doc_id)
SELECT d.doc_id, CASE WHEN d.text IS NULL THEN NULL ELSE coalesce(t, '') END AS text,
       coalesce(n, 0) AS n_lines, coalesce(x, 0) AS n_removed
FROM documents d LEFT JOIN cut USING (doc_id)
"""
