"""Secret scans with an incremental blob ledger, in DataFrame functions only.

Method. Every version of every text is addressed by the SHA-256 of its content. A ledger holds the pairs (blob, rule version)
that were scanned before. A scan takes one representative row for each blob whose pair is not in the ledger, finds spans in
it, and joins the findings of all known blobs back to every row ("path") that has the blob.

Spans. For one rule, ``split`` and ``regexp_extract_all`` see the same leftmost non-overlapping matches, so the running sum of
the lengths of what lies between and in them gives code-point offsets. Rules run only where a cheap test of the rule hits.

Scale. Hashing is map-only; one row of 40 bytes per version is grouped; each unseen text crosses the network once, streamed
past a hash table of representatives (no sort); findings are few and joined by digest, where a hot blob is split by AQE's skew join.

Defined results. Null text: the empty blob, no spans. Repeated rows: the same findings each. Overlapping spans of different rules
are all reported; ties in start go in the order of the rules. Very long texts: one row's expression, whose lists grow in pieces of
``TOGETHER`` matches, so that its time is in proportion to the matches. Empty
table: no rows. Extra columns are ignored; ``redacted`` keeps them.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, unused


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    #: The group whose length decides, and its least length in code points.
    group: int = 0
    least: int = 1
    #: A literal without which the rule can't match; "" if there is none.
    literal: str = ""


#: The base rules, in the order in which ties are listed. The two bounded runs are maximal, so a lower bound in the
#: pattern finds what a filter on the length of unbounded matches keeps.
BASE = (
    Rule("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]{16,}", literal="AKIA"),
    Rule("hex", r"[0-9a-f]{24,}"),
)
#: Further rules of public credential formats.
FURTHER = (
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", literal="PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", literal="eyJ"),
)
RULES = BASE + FURTHER


def rule_version(rules: tuple[Rule, ...]) -> str:
    return hashlib.sha256(repr(rules).encode()).hexdigest()[:16]


#: Matches of a long text that are taken together: their lists are copied as they grow, so they are kept short.
TOGETHER = 256
_SPANS = "array<struct<start:bigint,rank:int,end:bigint>>"


def _parts(values: Column) -> Column:
    """The array in pieces of ``TOGETHER`` elements."""
    return F.transform(F.sequence(F.lit(0), F.floor((F.greatest(F.size(values), F.lit(1)) - 1) / TOGETHER).cast("int")), lambda i: F.slice(values, (i * TOGETHER + 1).cast("int"), TOGETHER))


def rule_spans(text: Column, rule: Rule, order: int) -> Column:
    """Array of ``(start, rank, end)`` of the rule's matches that hold; null where there is no match at all."""
    between = F.split(text, rule.pattern, -1)
    hits = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))
    tested = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group)) if rule.group else hits
    steps = F.zip_with(
        F.slice(F.transform(between, lambda x: F.char_length(x)), 1, F.size(hits)),
        F.zip_with(hits, tested, lambda h, t: F.struct(F.char_length(h).alias("size"), (F.char_length(t) >= rule.least).alias("holds"))),
        lambda gap, hit: F.struct(gap.alias("gap"), hit["size"].alias("size"), hit["holds"].alias("holds")),
    )

    def walk(held: Column, step: Column) -> Column:
        begin = held["at"] + step["gap"]
        end = begin + step["size"]
        span = F.struct(begin.alias("start"), F.lit(order).alias("rank"), end.alias("end"))
        return F.struct(end.alias("at"), F.when(step["holds"], F.array_append(held["spans"], span)).otherwise(held["spans"]).alias("spans"))

    def piece(held: Column, part: Column) -> Column:
        start = F.struct(held["at"].alias("at"), F.array().cast(_SPANS).alias("spans"))
        return F.aggregate(part, start, walk, lambda own: F.struct(own["at"].alias("at"), F.array_append(held["done"], own["spans"]).alias("done")))

    start = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast(f"array<{_SPANS}>").alias("done"))
    found = F.aggregate(_parts(steps), start, piece, lambda held: F.flatten(held["done"]))
    likely = text.rlike(rule.pattern)
    return F.when((F.contains(text, F.lit(rule.literal)) & likely) if rule.literal else likely, found)


def all_spans(text: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """The spans of all rules in order of start, then of the rules."""
    none = F.array().cast(_SPANS)
    return F.sort_array(F.concat(*[F.coalesce(rule_spans(text, rule, i), none) for i, rule in enumerate(rules)]))


def blob_digest(text: Column) -> Column:
    return F.unhex(F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256))


@dataclass(frozen=True)
class Scan:
    """``paths``: one row per input row with its spans; ``findings``: one per blob that has some; ``ledger``: all pairs seen."""

    paths: DataFrame
    findings: DataFrame
    ledger: DataFrame


def scan(docs: DataFrame, ledger: DataFrame | None = None, known: DataFrame | None = None, rules: tuple[Rule, ...] = RULES, id_col: str = "doc_id", text_col: str = "text") -> Scan:
    """Scans the unseen blobs of ``docs``.

    ``ledger`` (``blob, rule_version``) and ``known`` (``blob, rule_version, spans``) are those that an earlier scan returned and the
    caller wrote; without them every blob is unseen. ``paths`` has ``id_col, blob, spans``.
    """
    version = rule_version(rules)
    versions = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("body"), blob_digest(F.col(text_col)).alias("blob"))
    addressed = cut(versions.select("id", "blob"))
    unseen = addressed.groupBy("blob").agg(F.min("id").alias("id"))
    if ledger is not None:
        unseen = unseen.join(ledger.filter(F.col("rule_version") == version).select("blob"), "blob", "left_anti")
    # The representatives are the built side: texts stream past their hash table.
    chosen = unseen.select(F.col("blob").alias("_blob"), F.col("id").alias("_id")).hint("shuffle_hash")
    bodies = versions.join(chosen, (F.col("blob") == F.col("_blob")) & F.col("id").eqNullSafe(F.col("_id")), "left_semi")
    fresh = bodies.select("blob", all_spans(F.col("body"), rules).alias("spans")).filter(F.size("spans") > 0)
    fresh = fresh.groupBy("blob").agg(F.first("spans").alias("spans")).withColumn("rule_version", F.lit(version))
    if known is not None:
        fresh = fresh.unionByName(known.filter(F.col("rule_version") == version).select("blob", "spans", "rule_version"))
    findings = cut(fresh)
    seen = unseen.select("blob", F.lit(version).alias("rule_version"))
    if ledger is not None:
        seen = seen.unionByName(ledger.select("blob", "rule_version"))
    paths = addressed.join(findings.select("blob", "spans"), "blob", "left")
    none = F.array().cast(_SPANS)
    return Scan(paths.select(F.col("id").alias(id_col), "blob", F.coalesce("spans", none).alias("spans")), findings, seen)


def spans_text(spans: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """``kind:start:end`` of the spans, joined by commas."""
    kinds = F.array(*[F.lit(rule.kind) for rule in rules])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(kinds, x["rank"] + 1), x["start"].cast("string"), x["end"].cast("string"))), ",")


def digest_columns(spans: Column, rules: tuple[Rule, ...] = RULES) -> list[Column]:
    """Counts and digest of the base rules' spans, and all spans as text."""
    base = F.filter(spans, lambda x: x["rank"] < len(BASE))
    def of(rank: int) -> Column:
        return F.size(F.filter(spans, lambda x: x["rank"] == rank)).cast("bigint")

    counts = [of(i).alias(f"n_{rule.kind}") for i, rule in enumerate(BASE)]
    return [*counts, F.sha2(spans_text(base, rules), 256).alias("base_sha256"), spans_text(spans, rules).alias("spans")]


def redacted(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``docs`` with every span replaced by ``[<kind>]``, all other columns and rows kept.

    Overlapping spans become one replacement with the kind of the first.
    """
    blob, spans = unused(docs, "_blob"), unused(docs, "_spans")
    found = scan(docs, id_col=id_col, text_col=text_col, rules=rules).findings.select(F.col("blob").alias(blob), F.col("spans").alias(spans))
    kinds = F.array(*[F.lit(f"[{rule.kind}]") for rule in rules])
    text = F.col(text_col)
    nothing = F.array().cast("array<string>")

    def piece(held: Column, part: Column) -> Column:
        """Takes the text up to the end of these spans from what is left, so that places are counted inside a short piece."""
        base = held["at"]
        size = (F.greatest(F.array_max(F.transform(part, lambda x: x["end"])), base) - base).cast("int")

        def within(own: Column) -> Column:
            def walk(now: Column, span: Column) -> Column:
                gap = F.substr(own, (now["at"] - base + 1).cast("int"), F.greatest(span["start"] - now["at"], F.lit(0)).cast("int"))
                out = F.when(span["start"] >= now["at"], F.concat(now["out"], F.array(gap, F.element_at(kinds, span["rank"] + 1)))).otherwise(now["out"])
                return F.struct(F.greatest(span["end"], now["at"]).alias("at"), out.alias("out"))

            return F.aggregate(part, F.struct(base.alias("at"), nothing.alias("out")), walk, lambda now: F.array_join(now["out"], ""))

        # A list of one makes the piece of text once for all spans in it.
        done = F.element_at(F.transform(F.array(F.substr(held["rest"], F.lit(1), size)), within), 1)
        return F.struct((base + size).alias("at"), F.substr(held["rest"], size + 1).alias("rest"), F.array_append(held["out"], done).alias("out"))

    begin = F.struct(F.lit(0).cast("bigint").alias("at"), text.alias("rest"), nothing.alias("out"))
    clean = F.aggregate(_parts(F.col(spans)), begin, piece, lambda held: F.concat(F.array_join(held["out"], ""), held["rest"]))
    joined = docs.join(found.hint("shuffle_hash"), blob_digest(text) == F.col(blob), "left")
    return joined.withColumn(text_col, F.when(F.col(spans).isNotNull(), clean).otherwise(text)).select(docs.columns)
