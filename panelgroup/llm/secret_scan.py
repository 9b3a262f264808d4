"""Secret scans with an incremental ledger of blobs, in DataFrame functions only.

Every version of a text is addressed by its content (SHA-256). The ledger holds one entry for each pair of blob and rule version that was
scanned, also if nothing was found. A scan takes the pairs that the ledger lacks, reads each such blob once, whatever number of paths
or versions share it, and joins the findings back to all paths.

A representative row per blob is chosen by an aggregate over hashes, so copies - a blob may have a third of all rows - never gather
their texts; the text moves once, dealt by (blob, path), which no hot blob unbalances. The join back to the paths carries
findings only and is left to adaptive execution's skew handling.

Positions come from the pieces between the matches: split() and regexp_extract_all() walk the same matches, so lengths in code points
add up to starts and ends.

Defined results: null texts count as empty; a null path is a path like any other; rows that repeat are reported alike.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Kind, pattern, group whose length counts (0: the match), least length.
RULES = (
    ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),  # maximal runs: as runs of any length of which the short ones are dropped
    ("provider", r"(?:gh[pousr]_|xox[abprs]-|sk_live_|AIza|eyJ)[A-Za-z0-9_.-]+", 0, 24),
    ("keyblock", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1),
    ("login", r"[a-z][a-z0-9+.-]+://[^\x00-\x20/:@]+:[^\x00-\x20/@]+@", 0, 1),
)
BASE = ("assign", "access", "hex")
SPAN = "array<struct<start:int,kind:int,end:int>>"


def rule_version(rules=RULES) -> str:
    import hashlib

    return hashlib.sha256(repr(rules).encode()).hexdigest()[:16]


def _found(index: int, kind: str, group: int, least: int) -> F.Column:
    """Spans of one rule from its matches m_, lengths that count g_ and the pieces between p_."""
    m, g, p = (F.col(f"{x}_{kind}") for x in "mgp")
    step = lambda state, i: F.struct(
        (state["at"] + F.length(F.element_at(p, i)) + F.length(F.element_at(m, i))).alias("at"),
        F.when(F.length(F.element_at(g, i)) >= least, F.concat(state["out"], F.array(F.struct((state["at"] + F.length(F.element_at(p, i))).alias("start"), F.lit(index).alias("kind"), (state["at"] + F.length(F.element_at(p, i)) + F.length(F.element_at(m, i))).alias("end"))))).otherwise(state["out"]).alias("out"),
    )
    empty = F.array().cast(SPAN)
    return F.when(F.size(m) > 0, F.aggregate(F.sequence(F.lit(1), F.size(m)), F.struct(F.lit(0).alias("at"), empty.alias("out")), step)["out"]).otherwise(empty)


def scan_texts(blobs: DataFrame, rules=RULES) -> DataFrame:
    """blobs (blob, text) -> (blob, spans): sorted by start, then rule."""
    matches = blobs.select("blob", "text", *[F.regexp_extract_all("text", F.lit(pattern), F.lit(0)).alias(f"m_{kind}") for kind, pattern, _, _ in rules])
    some = [(k, r) for k, r in enumerate(rules)]
    pieces = matches.select(
        "blob",
        *[f"m_{kind}" for kind, *_ in rules],
        *[F.when(F.size(f"m_{kind}") > 0, F.regexp_extract_all("text", F.lit(pattern), F.lit(group)) if group else F.col(f"m_{kind}")).alias(f"g_{kind}") for _, (kind, pattern, group, _) in some],
        *[F.when(F.size(f"m_{kind}") > 0, F.split("text", pattern, -1)).alias(f"p_{kind}") for _, (kind, pattern, _, _) in some],
    )
    return pieces.select("blob", F.array_sort(F.concat(*[_found(k, kind, group, least) for k, (kind, _, group, least) in some])).alias("spans"))


def versions_of(docs: DataFrame) -> DataFrame:
    """path, blob and text of each row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(F.col("doc_id").alias("path"), F.sha2(text.cast("binary"), 256).alias("blob"), text.alias("text"))


def new_entries(versions: DataFrame, ledger: DataFrame | None = None, rules=RULES) -> DataFrame:
    """Ledger entries (blob, rule_version, spans) of the blobs that this rule version hasn't seen."""
    version = rule_version(rules)
    first = versions.groupBy("blob").agg(F.min("path").alias("path"))
    if ledger is not None:
        first = first.join(ledger.where(F.col("rule_version") == version).select("blob").distinct(), "blob", "left_anti")
    v, f = versions.alias("v"), first.alias("f")
    texts = v.join(f, (F.col("v.blob") == F.col("f.blob")) & F.col("v.path").eqNullSafe(F.col("f.path")), "left_semi").select("blob", "text")
    return scan_texts(texts, rules).select("blob", F.lit(version).alias("rule_version"), "spans")


def report(versions: DataFrame, entries: DataFrame, rules=RULES) -> DataFrame:
    """Every path with its spans; entries: those of the ledger and the new ones."""
    found = entries.where((F.col("rule_version") == rule_version(rules)) & (F.size("spans") > 0)).groupBy("blob").agg(F.max("spans").alias("spans"))  # a path that repeats gives equal entries
    return versions.select("path", "blob").join(found, "blob", "left").select("path", "blob", F.coalesce("spans", F.array().cast(SPAN)).alias("spans"))


def written(spans: F.Column, rules=RULES) -> F.Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*[F.lit(r[0]) for r in rules])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(docs: DataFrame, spans: DataFrame, mask: str = "[secret]") -> DataFrame:
    """Texts of docs with every span replaced; spans: doc_id, spans as of report(). Overlapping spans are one."""
    d, found = docs.alias("d"), spans.select(F.col("doc_id").alias("found_id"), F.col("spans").alias("found_spans")).alias("f")
    joined = d.join(found, F.col("d.doc_id").eqNullSafe(F.col("f.found_id")), "left")
    text, at = F.col("d.text"), F.col("f.found_spans")
    step = lambda s, x: F.struct(
        F.greatest(s["at"], x["end"]).alias("at"),
        F.when(x["start"] >= s["at"], F.concat(s["out"], F.substring(text, s["at"] + 1, x["start"] - s["at"]), F.lit(mask))).otherwise(s["out"]).alias("out"),
    )
    done = F.aggregate(at, F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda s: F.concat(s["out"], F.substring(text, s["at"] + 1, F.length(text))))
    return joined.select(*[F.when(F.size(at) > 0, done).otherwise(text).alias("text") if c == "text" else F.col(f"d.`{c}`") for c in docs.columns])


def sql(rules=RULES) -> str:
    """The report's digest columns in DuckDB."""
    quoted = lambda p: "'" + p.replace("'", "''") + "'"
    parts = []
    for k, (kind, pattern, group, least) in enumerate(rules):
        parts.append(f"""SELECT doc_id, {k} AS kind, '{kind}' AS name, s, s + length(m[i]) AS e FROM (
  SELECT doc_id, i, m, g, list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0) AS s FROM (
    SELECT doc_id, m, g, p, unnest(range(1, len(m) + 1)) AS i FROM (
      SELECT doc_id, regexp_extract_all(t, {quoted(pattern)}) AS m, regexp_extract_all(t, {quoted(pattern)}, {group}) AS g, string_split_regex(t, {quoted(pattern)}) AS p FROM docs)))
  WHERE length(g[i]) >= {least}""")
    listed = "'" + "','".join(BASE) + "'"
    return f"""WITH docs AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
spans AS ({" UNION ALL ".join(parts)}),
per AS (SELECT doc_id, count(*) FILTER (name = 'assign') AS n_assign, count(*) FILTER (name = 'access') AS n_access, count(*) FILTER (name = 'hex') AS n_hex,
  string_agg(concat(name, ':', CAST(CAST(s AS BIGINT) AS VARCHAR), ':', CAST(CAST(e AS BIGINT) AS VARCHAR)), ',' ORDER BY s, kind) AS spans,
  string_agg(concat(name, ':', CAST(CAST(s AS BIGINT) AS VARCHAR), ':', CAST(CAST(e AS BIGINT) AS VARCHAR)), ',' ORDER BY s, kind) FILTER (name IN ({listed})) AS base FROM spans GROUP BY doc_id)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM docs LEFT JOIN per USING (doc_id)"""
