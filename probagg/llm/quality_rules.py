"""Quality rules by cross-document line frequency, with the base rules on single texts.

Lines are normalised (lower case, white space folded) and hashed; for each host the distinct documents with a line are
counted, exact copies of a text as one document. A line is boilerplate of a host if more than `min_docs` and more than
`share` of the host's distinct documents have it. Documents are rejected by the base rules (too few words; too many
words inside repeated three-word windows), or as depleted: with boilerplate removed, less than `left` of their words
remain. keep_good() returns the kept documents without their boilerplate lines; the query gives the verdicts.

Nulls: a null text has no words and no lines; a null host is a host of its own. Rows with equal doc_ids are judged each
on its own text. Extra columns are ignored. Only DataFrame functions. The text is read once; hashes and counts of lines
are stored in the shared folder, and only those are shuffled. Counting is in two steps (host, line, text), then (host,
line), so that a line in a third of all documents is added up before it moves.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import BLANK, materialise

MIN_DOCS, SHARE, LEFT = 20, 0.05, 0.5
MIN_WORDS, MAX_REPEAT = 50, 0.5


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, f"[{BLANK}]+", -1), lambda w: w != "")


def line_hash(line: Column) -> Column:
    """Of the line in lower case with white space folded."""
    return F.xxhash64(F.lower(F.trim(F.regexp_replace(line, f"[{BLANK}]+", " "))))


def base_counts(docs: DataFrame, text: str, keep: list[str]) -> DataFrame:
    """keep, and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long), lines array<string>."""
    step = docs.select(*keep, F.coalesce(F.col(text).cast("string"), F.lit("")).alias("_t"))
    step = step.select("*", words_of(F.col("_t")).alias("_w"), F.filter(F.split("_t", "\n", -1), lambda x: x.rlike(f"[^{BLANK}]")).alias("lines"))
    triples = F.transform(F.sequence(F.lit(0), F.size("_w") - 3), lambda i: F.xxhash64(F.get("_w", i), F.get("_w", i + 1), F.get("_w", i + 2)))
    step = step.select(
        *keep, "lines",
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.regexp_replace("_t", f"[{BLANK}]+", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("_t", "[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("_w") >= 3, triples).alias("_g"),
    )
    # only texts with a triple found twice are sorted
    step = step.withColumn("_s", F.when(F.size("_g") > F.size(F.array_distinct("_g")), F.array_sort(F.transform("_g", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    twice = F.filter("_s", lambda x, k: x["h"].eqNullSafe(F.get("_s", k - 1)["h"]) | x["h"].eqNullSafe(F.get("_s", k + 1)["h"]))
    inside = F.size(F.array_distinct(F.flatten(F.transform(twice, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))
    return step.withColumn("n_repeat_words", F.when(F.col("_s").isNull(), F.lit(0)).otherwise(inside).cast("long")).drop("_s", "_g")


def judge(docs: DataFrame, text: str = "text", host: str = "source", min_docs: int = MIN_DOCS, share: float = SHARE, left: float = LEFT, keys: bool = False) -> DataFrame:
    """doc_id, the base columns, base_failed, n_removed_words, n_removed_lines, kept (with `keys`: host and content, the
    text's hash, and gone, the hashes of its boilerplate lines or null); one row for each row of docs."""
    rows = docs.select(F.col("doc_id").alias("doc_id"), F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"), F.col(text).cast("string").alias("text"))
    counted = base_counts(rows.withColumn("content", F.xxhash64("text")), "text", ["doc_id", "host", "content"])
    stored = materialise(
        counted.withColumn("lines", F.transform("lines", lambda x: F.struct(line_hash(x).alias("h"), F.size(words_of(x)).alias("n"))))
        .withColumn("row", F.monotonically_increasing_id())
    )
    seen = stored.select("host", "content", F.explode(F.array_distinct(F.transform("lines", lambda x: x["h"]))).alias("h"))
    per_line = seen.groupBy("host", "h", "content").agg(F.lit(1).alias("one")).groupBy("host", "h").agg(F.count("one").alias("docs"))
    per_host = stored.groupBy("host", "content").agg(F.lit(1).alias("one")).groupBy("host").agg(F.count("one").alias("all_docs"))
    often = per_line.filter(F.col("docs") > min_docs).join(per_host, "host").filter(F.col("docs") > share * F.col("all_docs")).select("host", "h")
    lines = stored.select("row", "host", F.explode("lines").alias("l")).select("row", "host", F.col("l.h").alias("h"), F.col("l.n").alias("n"))
    gone = lines.join(often, ["host", "h"]).groupBy("row").agg(F.sum("n").alias("n_removed_words"), F.count("n").alias("n_removed_lines"), *([F.collect_set("h").alias("gone")] if keys else []))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > int(100 * MAX_REPEAT) * F.col("n_words"))
    out = stored.drop("lines", *([] if keys else ["content", "host"])).join(gone, "row", "left").na.fill(0, ["n_removed_words", "n_removed_lines"])
    return out.withColumn("base_failed", failed).withColumn(
        "kept", ~F.col("base_failed") & (F.col("n_words") - F.col("n_removed_words") >= left * F.col("n_words"))
    ).drop("row")


def keep_good(docs: DataFrame, text: str = "text", host: str = "source") -> DataFrame:
    """The rows of docs that the verdict keeps, without the boilerplate lines of their host in the text (blank lines and
    all other lines stay as they were, a text without such lines too); other columns as they were."""
    verdict = judge(docs, text, host, keys=True).filter("kept")
    good = verdict.select(F.col("doc_id").alias("_q_d"), F.col("content").alias("_q_c"), F.col("host").alias("_q_h"), F.col("gone").alias("_q_g")).dropDuplicates(["_q_d", "_q_c", "_q_h"])
    same = F.col("doc_id").eqNullSafe(F.col("_q_d")) & (F.xxhash64(F.col(text).cast("string")) == F.col("_q_c")) & (F.coalesce(F.col(host).cast("string"), F.lit("")) == F.col("_q_h"))
    left = F.filter(F.split(F.col(text), "\n", -1), lambda x: ~(x.rlike(f"[^{BLANK}]") & F.array_contains("_q_g", line_hash(x))))
    cleaned = F.when(F.col("_q_g").isNull(), F.col(text)).otherwise(F.array_join(left, "\n"))
    return docs.join(good, same).withColumn(text, cleaned).select(docs.columns)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return judge(docs)


#: The verdict, for the query and the pipeline's oracle; {docs} has doc_id, text, source.
ORACLE = r"""
WITH d AS (SELECT doc_id, coalesce(source, '') AS host, coalesce(text, '') AS t FROM {docs}),
w AS (SELECT doc_id, host, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
g AS (SELECT doc_id, i, ws[i + 1] || ' ' || ws[i + 2] || ' ' || ws[i + 3] AS k
      FROM (SELECT doc_id, ws, unnest(range(0, len(ws) - 2)) AS i FROM w WHERE len(ws) >= 3)),
tw AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS c FROM g) WHERE c > 1),
rep AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM (SELECT doc_id, i, unnest([0, 1, 2]) AS j FROM tw) GROUP BY doc_id),
ln AS (SELECT doc_id, host, md5(t) AS content, lower(trim(regexp_replace(x, '[\x20\x09-\x0D]+', ' ', 'g'))) AS k,
              len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS n
       FROM (SELECT doc_id, host, t, unnest(ls) AS x FROM w)),
pl AS (SELECT host, k, count(DISTINCT content) AS c FROM ln GROUP BY host, k),
ph AS (SELECT host, count(DISTINCT md5(t)) AS c FROM d GROUP BY host),
bad AS (SELECT pl.host, pl.k FROM pl JOIN ph USING (host) WHERE pl.c > 20 AND pl.c > 0.05 * ph.c),
gone AS (SELECT doc_id, sum(n)::BIGINT AS words, count(*) AS lines FROM ln JOIN bad USING (host, k) GROUP BY doc_id),
base AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
                length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
                (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words,
                coalesce(gone.words, 0) AS n_removed_words, coalesce(gone.lines, 0) AS n_removed_lines
         FROM w LEFT JOIN rep USING (doc_id) LEFT JOIN gone USING (doc_id))
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND 2 * (n_words - n_removed_words) >= n_words AS kept
FROM base
"""
