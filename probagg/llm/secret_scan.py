"""Secret scan with multipart credential linking.

Base findings, each kind's leftmost non-overlapping matches: assign, access, hex (see PATTERNS and LEAST). Linking adds
weak candidates that say little alone: a name of an account (`login`), an address (`endpoint`), an unlabelled token of
letters of both cases and digits (`token`). They are reported only when complementary parts co-occur: within `scope`
code points, an identifier (access, login), a secret (assign, hex, token) and for an endpoint both. Parts are rows of
(document, start, end); a cell is `scope` code points wide, so an interval join is an equality join on the document and
the cells that a part touches, then a distance test, and never a product of a document's parts with each other: of a
cell only the first start and the last end of each role are met.

Places are running sums of the lengths of matches and of what stands between them, so a text full of secrets takes time
in proportion to its length (but for a sort of its matches). Positions are code points, ends exclusive. Nulls: a null
or empty text has no findings; a null doc_id is kept. Rows with equal doc_ids, and repeated rows, are scanned each on
its own, and come back as often as they came. Texts of any length are scanned whole. Ties: findings that start at one
place are listed in the order of kinds. Extra columns are ignored. An empty table gives an empty one. Only DataFrame
functions; what is written and moved are lengths and positions, never text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from probagg.llm.common import materialise, text_or_empty

#: The kinds in their order, the pattern and the least characters (of group 2 for assign).
KINDS = ("assign", "access", "hex", "login", "endpoint", "token")
PATTERNS = {
    "assign": r"((?i:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)",
    "access": r"AKIA[A-Z0-9]+",
    "hex": r"[0-9a-f]+",
    "login": r"(?i:user(?:name)?|login|account|client_?id)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9_.@-]+",
    "endpoint": r"(?:https?|ftp|s3|jdbc:[a-z]+|postgres|mysql|mongodb|redis|amqp)://[^\x20\x09-\x0D\"'<>]+",
    "token": r"(?<![A-Za-z0-9+/_=-])(?=[A-Za-z0-9+/_-]*[0-9])(?=[A-Za-z0-9+/_-]*[a-z])(?=[A-Za-z0-9+/_-]*[A-Z])[A-Za-z0-9+/_-]{20,}",
}
LEAST = {"assign": 12, "access": 18, "hex": 16}
#: What is searched for: where a match runs on as far as it can, its least length is part of the pattern.
SEARCH = PATTERNS | {"access": r"AKIA[A-Z0-9]{14,}", "hex": r"[0-9a-f]{16,}"}
#: What a quick test of the whole text looks for; one that fails cannot match the pattern above it.
QUICK = {
    "assign": r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]",
    "access": r"AKIA[A-Z0-9]",
    "hex": r"[0-9a-f]{16}",
    "login": r"(?i:user(?:name)?|login|account|client_?id)[\"']?\x20*[:=]",
    "endpoint": r"://",
    "token": r"[A-Za-z0-9+/_-]{20}",
}
SCOPE = 200
ROLE = {"assign": "secret", "hex": "secret", "token": "secret", "access": "id", "login": "id", "endpoint": "place"}


def pieces(text: Column, kind: str) -> Column:
    """array<struct<k, i, gap, hit, ok>> of one kind, empty where the quick test fails: the lengths of each match and of what
    stands before it, and whether the match counts."""
    hits = F.regexp_extract_all(text, F.lit(SEARCH[kind]), F.lit(0))
    values = F.regexp_extract_all(text, F.lit(SEARCH[kind]), F.lit(2)) if kind == "assign" else hits
    parts = F.arrays_zip(F.split(text, SEARCH[kind], -1).alias("gap"), hits.alias("hit"), values.alias("value"))
    made = F.transform(
        F.filter(parts, lambda x: x["hit"].isNotNull()),
        lambda x, i: F.struct(
            F.lit(KINDS.index(kind)).alias("k"), i.alias("i"), F.length(x["gap"]).alias("gap"), F.length(x["hit"]).alias("hit"), (F.length(x["value"]) >= LEAST.get(kind, 1)).alias("ok")
        ),
    )
    return F.when(text.rlike(QUICK[kind]), made).otherwise(F.array().cast("array<struct<k:int,i:int,gap:int,hit:int,ok:boolean>>"))


def spans_of(found: DataFrame) -> DataFrame:
    """row, k, s, e of found (row, pieces): places are running sums of the lengths before, by row and kind."""
    each = found.select("row", F.explode("pieces").alias("x")).select("row", "x.*")
    upto = F.sum(F.col("gap") + F.col("hit")).over(Window.partitionBy("row", "k").orderBy("i").rowsBetween(Window.unboundedPreceding, 0))
    return each.withColumn("e", upto.cast("int")).filter("ok").select("row", "k", (F.col("e") - F.col("hit")).alias("s"), "e")


def _cells(spans: DataFrame, scope: int, beyond: int = 0) -> DataFrame:
    """A row for each cell that a span touches, and for `beyond` more on each side."""
    low, high = F.floor(F.col("s") / scope) - beyond, F.floor((F.col("e") - 1) / scope) + beyond
    return spans.withColumn("cell", F.explode(F.sequence(low, high)))


def linked_parts(base: DataFrame, weak: DataFrame, scope: int) -> DataFrame:
    """The weak parts (row, k, s, e) that have their complement within `scope`, and that no base part overlaps."""
    over = _cells(base.select("row", F.col("s").alias("bs"), F.col("e").alias("be"), "s", "e"), scope).select("row", "cell", "bs", "be")
    inside = _cells(weak, scope).join(over, ["row", "cell"]).filter("bs < e AND s < be").select("row", "k", "s", "e")
    weak = weak.join(inside.distinct(), ["row", "k", "s", "e"], "left_anti")
    role = F.element_at(F.lit([ROLE[k] for k in KINDS]), F.col("k") + 1)
    weak = weak.withColumn("role", role)
    near = base.join(weak.select("row").distinct(), "row", "left_semi").withColumn("role", role)
    # of each cell and role the first start and the last end are enough: they are the nearest to what lies outside of it
    edge = _cells(near.unionByName(weak), scope).groupBy("row", "cell", "role").agg(F.min("s").alias("lo"), F.max("e").alias("hi"))
    other = edge.select("row", "cell", F.col("role").alias("other"), "lo", "hi")
    close = _cells(weak, scope, 1).join(other, ["row", "cell"]).filter((F.col("role") != F.col("other")) & (F.col("lo") < F.col("e") + scope) & (F.col("hi") > F.col("s") - scope))
    has = lambda x: F.array_contains("others", x)
    needs = F.when(F.col("role") == "place", has("id") & has("secret")).when(F.col("role") == "secret", has("id") | has("place")).otherwise(has("secret"))
    return close.groupBy("row", "k", "s", "e", "role").agg(F.collect_set("other").alias("others")).filter(needs).select("row", "k", "s", "e")


def _listed(spans: Column) -> Column:
    """kind:start:end by start, then kind, then end; comma-joined."""
    ordered = F.array_sort(F.transform(spans, lambda x: F.struct(x["s"], x["k"], x["e"])))
    return F.array_join(F.transform(ordered, lambda x: F.concat_ws(":", F.element_at(F.lit(list(KINDS)), x["k"] + 1), x["s"].cast("string"), x["e"].cast("string"))), ",")


def scan(docs: DataFrame, text: str = "text", scope: int = SCOPE) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, n_weak (long), base_sha256, spans; one row for each row of docs."""
    rows = docs.select(F.col("doc_id").alias("doc_id"), text_or_empty(text).alias("t"))
    found = rows.select("doc_id", F.monotonically_increasing_id().alias("row"), F.concat(*[pieces(F.col("t"), k) for k in KINDS]).alias("pieces"))
    stored = materialise(found)
    spans = materialise(spans_of(stored))
    base, weak = spans.filter("k < 3"), spans.filter("k >= 3")
    kept = base.unionByName(linked_parts(base, weak, scope))
    lists = kept.groupBy("row").agg(F.collect_list(F.struct("k", "s", "e")).alias("all"))
    out = stored.select("doc_id", "row").join(lists, "row", "left").withColumn("all", F.coalesce("all", F.array().cast("array<struct<k:int,s:int,e:int>>")))
    count = lambda k: F.size(F.filter("all", lambda x: x["k"] == k)).cast("long")
    return out.select(
        "doc_id",
        count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"),
        F.size(F.filter("all", lambda x: x["k"] >= 3)).cast("long").alias("n_weak"),
        F.sha2(_listed(F.filter("all", lambda x: x["k"] < 3)), 256).alias("base_sha256"),
        _listed(F.col("all")).alias("spans"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
