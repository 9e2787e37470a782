"""Secret scanning with corpus-wide ownership, in DataFrame operations only.

Candidates are found by anchored patterns in whole texts.  Each candidate's hash is then aggregated over
the corpus by distinct documents (the repositories) and distinct sources (the owners), pre-aggregated by
owner so that a value copied everywhere never meets in one task: a value of WIDE owners or more is a
widely copied example, the others are owner-specific and look live.

Positions come from the gaps between matches: the pattern `\\G(.*?)(match)` is applied until it fails, so
lengths of gaps and matches add up to code-point offsets, and a text is read once.

Kinds: assign, access and hex are the base; pem (private keys, from the header to the end line where there is
one) and jwt are added by the method.

Defined results: null text counts as empty, which has no spans; equal values in one document are spans
each but one repository; a null source is an owner of its own; rows that repeat a doc_id share its
ownership counts, and each is masked by its own values, without a doc_id too; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treegrow.llm.common import cut

# The candidate patterns, in the order of kinds.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
PATTERNS = (
    ("assign", ASSIGN, 6),
    ("access", r"AKIA[A-Z0-9]+", 20),
    ("hex", r"[0-9a-f]{24,}", 24),
    ("pem", r"-----BEGIN[A-Z ]*PRIVATE KEY-----(?:.*?-----END[A-Z ]*PRIVATE KEY-----)?", 1),
    ("jwt", r"eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 1),
)
BASE = ("assign", "access", "hex")
WIDE = 3
MASK = "<SECRET>"

_SPAN = "array<struct<start:int,ord:int,stop:int,kind:string,value:string>>"


def _found(text: Column, order: int) -> Column:
    """Spans of one kind: gaps and matches in turn, short values dropped after matching."""
    kind, pattern, least = PATTERNS[order]
    walk = F.lit(rf"(?s)\G(.*?)({pattern})")
    value = F.regexp_extract_all(text, walk, F.lit(4)) if kind == "assign" else F.regexp_extract_all(text, walk, F.lit(2))
    parts = F.arrays_zip(F.regexp_extract_all(text, walk, F.lit(1)).alias("gap"), F.regexp_extract_all(text, walk, F.lit(2)).alias("hit"), value.alias("value"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        stop = start + F.length(x["hit"])
        span = F.struct(start.alias("start"), F.lit(order).alias("ord"), stop.alias("stop"), F.lit(kind).alias("kind"), x["value"].alias("value"))
        return F.struct(stop.alias("at"), F.concat(acc["out"], F.array(span)).alias("out"))

    zero = F.struct(F.lit(0).alias("at"), F.array().cast(_SPAN).alias("out"))
    spans = F.aggregate(parts, zero, step, lambda acc: acc["out"])
    kept = F.filter(spans, lambda s: F.length(s["value"]) >= least)
    return F.when(text.rlike("(?s)" + pattern), kept).otherwise(F.array().cast(_SPAN))


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id, source, row (key of the doc_id and text), spans: every candidate of every text, by start, then kind."""
    text = F.coalesce(F.col("text"), F.lit(""))
    spans = F.array_sort(F.concat(*(_found(text, k) for k in range(len(PATTERNS)))))
    return docs.select("doc_id", "source", F.xxhash64("doc_id", "text").alias("row"), spans.alias("spans"))


def listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")


def ownership(found: DataFrame) -> DataFrame:
    """value_hash, repositories, owners of every candidate value in the corpus."""
    values = found.select("doc_id", F.coalesce("source", F.lit("\0")).alias("owner"), F.explode("spans").alias("s")).where("s.kind <> 'pem'")
    values = values.select("doc_id", "owner", F.sha2("s.value", 256).alias("value_hash"))
    by_document = values.groupBy("value_hash", "owner", "doc_id").agg(F.count("*").alias("n"))
    by_owner = by_document.groupBy("value_hash", "owner").agg(F.count("*").alias("n"))
    return by_owner.groupBy("value_hash").agg(F.sum("n").alias("repositories"), F.count("*").alias("owners"))


def judged(found: DataFrame, wide: int = WIDE, by: str = "doc_id") -> DataFrame:
    """``by``, n_live, n_copied, live (the distinct owner-specific values) of documents with candidates."""
    spans = found.where(F.size("spans") > 0).select(by, F.explode("spans").alias("s")).select(by, "s.kind", "s.value", F.sha2("s.value", 256).alias("value_hash"))
    owners = ownership(found)
    joined = spans.join(owners, "value_hash", "left").withColumn("live", F.coalesce(F.col("owners") < wide, F.lit(True)))
    return joined.groupBy(by).agg(
        F.sum(F.col("live").cast("long")).alias("n_live"),
        F.sum((~F.col("live")).cast("long")).alias("n_copied"),
        F.collect_set(F.when(F.col("live"), F.col("value"))).alias("live"),  # one document's own values
    )


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_live, n_copied of every document."""
    found = cut(candidates(docs))

    def count(kind: str) -> Column:
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    base = F.filter("spans", lambda s: s["ord"] < len(BASE))
    per_doc = found.select("doc_id", *map(count, BASE), F.sha2(listed(base), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))
    verdict = judged(found).drop("live")
    zero = F.lit(0).cast("long")
    return per_doc.join(verdict, "doc_id", "left").select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", F.coalesce("n_live", zero).alias("n_live"), F.coalesce("n_copied", zero).alias("n_copied"))


def redact(docs: DataFrame) -> DataFrame:
    """The documents, all columns, with every owner-specific value replaced by MASK; n_chars follows the text."""
    live = judged(cut(candidates(docs)), by="row").where("n_live > 0").select("row", "live")
    joined = docs.alias("d").join(live.alias("s"), F.xxhash64("d.doc_id", "d.text") == F.col("s.row"), "left")
    longest = F.array_sort("s.live", lambda x, y: F.length(y) - F.length(x))
    text = F.when(F.col("s.live").isNull(), F.col("d.text")).otherwise(F.aggregate(longest, F.col("d.text"), lambda t, v: F.replace(t, v, F.lit(MASK))))
    columns = {c: F.col(f"d.`{c}`") for c in docs.columns} | {"text": text}
    if "n_chars" in docs.columns:
        columns["n_chars"] = F.when(F.col("s.live").isNull(), F.col("d.n_chars")).otherwise(F.length(text).cast(dict(docs.dtypes)["n_chars"]))
    return joined.select(*(x.alias(c) for c, x in columns.items()))


def oracle(wide: int = WIDE) -> str:
    """The scan in DuckDB's SQL."""
    parts = []
    for k, (kind, pattern, least) in enumerate(PATTERNS):
        walk = "'(?s)(.*?)(" + pattern.replace("'", "''") + ")'"
        parts.append(f"SELECT doc_id, source, {k} AS ord, '{kind}' AS kind, {least} AS least, regexp_extract_all(coalesce(text, ''), {walk}, 1) AS g, regexp_extract_all(coalesce(text, ''), {walk}, 2) AS h, regexp_extract_all(coalesce(text, ''), {walk}, {4 if kind == 'assign' else 2}) AS v FROM documents")
    return f"""
WITH m AS ({' UNION ALL '.join(parts)}),
s AS (SELECT doc_id, source, ord, kind, least, v[i] AS value, list_sum(list_transform(g[1:i], lambda x: length(x)))::BIGINT + coalesce(list_sum(list_transform(h[1:i - 1], lambda x: length(x))), 0)::BIGINT AS start, length(h[i]) AS n
      FROM (SELECT *, unnest(range(1, len(h) + 1)) AS i FROM m)),
c AS (SELECT * FROM s WHERE length(value) >= least),
own AS (SELECT value, count(DISTINCT coalesce(source, chr(1))) AS owners FROM c WHERE kind <> 'pem' GROUP BY value),
j AS (SELECT c.*, coalesce(owners < {wide}, true) AS live, kind || ':' || start || ':' || (start + n) AS label FROM c LEFT JOIN own ON c.value = own.value),
a AS (SELECT doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex,
             string_agg(label, ',' ORDER BY start, ord) FILTER (ord < {len(BASE)}) AS base, string_agg(label, ',' ORDER BY start, ord) AS spans,
             count(*) FILTER (live) AS n_live, count(*) FILTER (NOT live) AS n_copied FROM j GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256,
       coalesce(spans, '') AS spans, coalesce(n_live, 0) AS n_live, coalesce(n_copied, 0) AS n_copied
FROM documents d LEFT JOIN a ON d.doc_id = a.doc_id"""
