"""Secret scans over an incremental blob ledger, in DataFrame functions only.

A blob is the content address (SHA-256) of one version of a text. Each pair of blob and rule version is
scanned once, whatever number of paths (documents, revisions) share the blob; findings go back to all paths.
The ledger is a table, ``blob, seen, spans``: which rules at which versions a blob has met, and what they found.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgeworks.plans.session import stored

# The three base patterns with their least lengths, in the order in which kinds are listed.
ASSIGN = (
    r"([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]"
    r"|[Aa][Pp][Ii]_?[Kk][Ee][Yy])[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
)
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"


@dataclass(frozen=True)
class Rule:
    """``group`` is the part whose length must reach ``least``; ``base`` rules form the base digest."""

    kind: str
    pattern: str
    group: int
    least: int
    base: bool = True
    version: int = 1

    @property
    def tag(self) -> str:
        return f"{self.kind}@{self.version}"


RULES = (
    Rule("assign", ASSIGN, 2, 12),
    Rule("access", ACCESS, 0, 18),
    Rule("hex", HEX, 0, 16),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1, False),
    Rule("vendor", r"gh[pousr]_[A-Za-z0-9]{36}|xox[abprs]-[A-Za-z0-9-]{10,}", 0, 1, False),
)
BROADCAST_ROWS = 100_000  # blobs with findings; more are joined by a shuffle


def _runs_only(rule: Rule) -> str:
    """A run of one class is maximal, so its least length can stand in the pattern and short runs never match."""
    return {HEX: rf"[0-9a-f]{{{rule.least},}}", ACCESS: rf"AKIA[A-Z0-9]{{{rule.least - 4},}}"}.get(rule.pattern, rule.pattern)


def rule_spans(text: Column, rule: Rule, order: int) -> Column:
    """array<struct<start,ord,kind,end>>: gaps between matches and the matches' lengths give the places."""
    pattern = F.lit(_runs_only(rule))
    found = F.regexp_extract_all(text, pattern, F.lit(0))
    gaps = F.split(text, _runs_only(rule), -1)
    size = F.regexp_extract_all(text, pattern, F.lit(rule.group)) if rule.group else found
    row = lambda g, m, s: F.struct(F.char_length(g).alias("g"), F.char_length(m).alias("m"), F.char_length(s).alias("s"))
    zipped = F.transform(F.arrays_zip(found.alias("m"), F.slice(gaps, F.lit(1), F.size(found)).alias("g"), size.alias("s")), lambda z: row(z["g"], z["m"], z["s"]))
    none = F.array().cast("array<struct<start:int,ord:int,kind:string,end:int>>")
    span = lambda a, z: F.struct((a["at"] + z["g"]).alias("start"), F.lit(order).alias("ord"), F.lit(rule.kind).alias("kind"), (a["at"] + z["g"] + z["m"]).alias("end"))
    walked = F.aggregate(
        zipped,
        F.struct(F.lit(0).alias("at"), none.alias("out")),
        lambda a, z: F.struct(
            (a["at"] + z["g"] + z["m"]).alias("at"),
            F.when(z["s"] >= rule.least, F.concat(a["out"], F.array(span(a, z)))).otherwise(a["out"]).alias("out"),
        ),
        lambda a: a["out"],
    )
    return F.when(text.rlike(_runs_only(rule)), walked).otherwise(none)


def addressed(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the content address ``blob`` and the scanned ``content`` (null: empty); they replace columns of these names."""
    content = F.coalesce(F.col(text).cast("string"), F.lit(""))
    return docs.withColumns({"content": content, "blob": F.sha2(content.cast("binary"), 256)})


def unseen_pairs(versions: DataFrame, ledger: DataFrame | None, rules=RULES) -> DataFrame:
    """``blob, rule``: the pairs of blob and rule version that the ledger does not have."""
    pool = versions.select("blob").distinct()
    tags = F.array(*[F.lit(r.tag) for r in rules])
    if ledger is None:
        return pool.select("blob", F.explode(tags).alias("rule"))
    return pool.join(ledger.select("blob", "seen"), "blob", "left").select("blob", F.explode(F.array_except(tags, F.coalesce("seen", F.array().cast("array<string>")))).alias("rule"))


def update_ledger(docs: DataFrame, ledger: DataFrame | None = None, rules=RULES) -> DataFrame:
    """The ledger after ``docs``, which may hold every historical version: only unseen pairs of blob and rule version are scanned.

    A rule whose version changed replaces its findings in blobs that are at hand; other rules' findings stay as they are.
    """
    pool = addressed(docs).groupBy("blob").agg(F.first("content").alias("content"))
    found = [rule_spans(F.col("content"), r, i) for i, r in enumerate(rules)]
    tags = F.array(*[F.lit(r.tag) for r in rules])
    if ledger is None:
        return pool.select("blob", F.array_sort(tags).alias("seen"), F.sort_array(F.concat(*found)).alias("spans"))
    none = F.array().cast("array<struct<start:int,ord:int,kind:string,end:int>>")
    rows = ledger.join(pool, "blob", "full_outer").withColumns({"seen": F.coalesce("seen", F.array().cast("array<string>")), "spans": F.coalesce("spans", none)})
    fresh = F.array_except(tags, F.col("seen"))
    rows = rows.withColumn("fresh", F.when(F.col("content").isNotNull(), fresh).otherwise(F.array().cast("array<string>")))
    stale = lambda kind: F.coalesce(F.exists("fresh", lambda t: t == F.concat(kind, F.lit("@"), F.substring_index(t, "@", -1))), F.lit(False))
    parts = [F.when(F.array_contains("fresh", r.tag), f).otherwise(none) for r, f in zip(rules, found, strict=True)]
    kept = F.filter("spans", lambda s: ~stale(s["kind"]))
    seen = F.array_union(F.filter("seen", lambda t: ~stale(F.substring_index(t, "@", 1))), F.col("fresh"))
    here = F.size("fresh") > 0
    return rows.select(
        "blob", F.when(here, F.array_sort(seen)).otherwise(F.col("seen")).alias("seen"),
        F.when(here, F.sort_array(F.concat(kept, *parts))).otherwise(F.col("spans")).alias("spans"))


def findings(docs: DataFrame, ledger: DataFrame) -> DataFrame:
    """``docs`` (with their ``blob``) and ``spans``, joined back to every path that holds the blob; ``spans`` replaces a column of that name.

    Few blobs with findings are broadcast, so that copies of one blob do not meet in a task.
    """
    hit = ledger.filter(F.size("spans") > 0).select("blob", "spans")
    none = F.array().cast(hit.schema["spans"].dataType)
    few = hit.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    return docs.drop("spans").join(F.broadcast(hit) if few else hit, "blob", "left").withColumn("spans", F.coalesce("spans", none))


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame, ledger: DataFrame | None = None, rules=RULES) -> DataFrame:
    """One row per document: counts of the base kinds, the base digest and all spans.

    The updated ledger is written to the shared folder and read from there. Null text is empty and has no spans;
    repeated rows and null doc_ids give rows of their own; other columns of ``docs`` do not matter; spans that start
    at one place come in the order of the rules; an empty table gives no rows.
    """
    base = [i for i, r in enumerate(rules) if r.base]
    after = stored(update_ledger(docs.select("text"), ledger, rules))
    out = findings(addressed(docs.select("doc_id", "text")).select("doc_id", "blob"), after)
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return out.select(
        "doc_id",
        *[count(r.kind).alias(f"n_{r.kind}") for r in rules if r.base],
        F.sha2(_joined(F.filter("spans", lambda s: s["ord"].isin(base))).cast("binary"), 256).alias("base_sha256"),
        _joined(F.col("spans")).alias("spans"),
    )


def redact(docs: DataFrame, rules=RULES, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every found span replaced by ``mark``; all rows stay, clean and null texts unchanged.

    Overlapping spans are cut once. Columns of any name come through as they are, but for ``n_chars`` of changed
    rows. Repeated rows are cut alike; an empty table gives no rows.
    """
    after = stored(update_ledger(docs.select("text"), None, rules))
    out = findings(addressed(docs.select("text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"))), after)
    piece = lambda a, s: F.struct(
        F.greatest(a["at"], s["end"]).alias("at"),
        F.when(s["start"] >= a["at"], F.concat(a["out"], F.substring(F.col("content"), a["at"] + 1, s["start"] - a["at"]), F.lit(mark))).otherwise(a["out"]).alias("out"),
    )
    cut = F.aggregate("spans", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), piece, lambda a: F.concat(a["out"], F.substring(F.col("content"), a["at"] + 1, F.char_length("content"))))
    hit = F.size("spans") > 0
    out = out.withColumn("__cut", F.when(hit, cut))
    new = {"text": F.col("__cut"), "n_chars": F.char_length("__cut").cast("long")}
    row = lambda c: F.col("__row").getField(c)
    return out.select(*[(F.when(hit, new[c]).otherwise(row(c)) if c in new else row(c)).alias(c) for c in docs.columns])


def ctes(source: str = "documents", rules=RULES) -> str:
    """DuckDB common tables; the last, ``s_spans``, has ``rn, ord, kind, s, e`` of each span of the numbered rows ``s_text``."""
    parts = []
    for i, r in enumerate(rules):
        p = r.pattern.replace("'", "''")
        parts.append(f"""
        SELECT rn, {i} AS ord, '{r.kind}' AS kind, s, s + length(m) AS e FROM (
          SELECT rn, m, v, length(g) + sum(length(g) + length(m)) OVER (PARTITION BY rn ORDER BY k) - length(g) - length(m) AS s FROM (
            SELECT rn, k, ms[k] AS m, vs[k] AS v, gs[k] AS g FROM (
              SELECT rn, ms, vs, gs, unnest(range(1, len(ms) + 1)) AS k FROM (
                SELECT rn, regexp_extract_all(t, '{p}') AS ms, regexp_extract_all(t, '{p}', {r.group}) AS vs, string_split_regex(t, '{p}') AS gs FROM s_text)))
        ) WHERE length(v) >= {r.least}""")
    return f"""s_text AS (SELECT row_number() OVER () AS rn, *, coalesce(text, '') AS t FROM {source}),
    s_spans AS ({' UNION ALL '.join(parts)})"""


def oracle() -> str:
    base = [i for i, r in enumerate(RULES) if r.base]
    one = lambda cond: f"string_agg(kind || ':' || CAST(s AS BIGINT) || ':' || CAST(e AS BIGINT), ',' ORDER BY s, ord) {cond}"
    kinds = ", ".join(f"count(kind) FILTER (WHERE kind = '{r.kind}') AS n_{r.kind}" for r in RULES if r.base)
    return f"""WITH {ctes()}
    SELECT any_value(doc_id) AS doc_id, {kinds},
      sha256(coalesce({one(f"FILTER (WHERE ord IN ({', '.join(map(str, base))}))")}, '')) AS base_sha256,
      coalesce({one("FILTER (WHERE kind IS NOT NULL)")}, '') AS spans
    FROM s_text LEFT JOIN s_spans USING (rn) GROUP BY rn"""
