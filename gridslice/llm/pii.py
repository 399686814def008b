"""Personal data: fixed forms, and identifiers found through the contexts they stand in.

Base kinds are regular expressions with a check of what they match.  The method goes on
from there.  A keyed context is a label followed by a mark (``password=``, ``token = "``);
the value behind it is generalised to a form (character class and length).  Values that
are base entities, or have a fixed form of an access key, are seeds.  Patterns (contexts)
and instances (forms) make a bipartite graph, weighted by how often they meet; scores go
back and forth between them for a few rounds, and patterns that end above a threshold
mark every value behind them.

All of it is DataFrame expressions.  The graph holds every context with ``min_values``
values, however many others there are, and stays distributed.  Accepted patterns go along
with the scan as a list while there are ``max_listed`` of them at most; beyond that they
are joined to the contexts that stand in each text, with the same result.

A context is a label of 2 to 31 letters, ``_`` or ``-``, up to three blanks, one of ``:``,
``=`` and ``#``, up to three blanks and perhaps a quote: that is the form of a pattern.
Values in other places are found by their form only.

Matches are found without backtracking into what was read (possessive loops where that
cannot change a match), so very long texts need neither deep stacks nor quadratic time.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridslice.llm.common import cut_lineage, replace_columns, running_sums, settled, text_or_empty, written

#: Kinds in the order of results.  ``key`` and ``context`` are the method's own.
KINDS = ("email", "ip", "card", "phone", "key", "context")
BASE_KINDS = KINDS[:4]

_LOCAL = "A-Za-z0-9._%+-"
#: What the fixed forms come to as Java expressions; a start inside a run of its own first
#: class could only fail, unless the last match ended there.
PATTERNS = {
    "email": rf"(?:\G|(?<![{_LOCAL}]))[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
    "key": r"(?<![A-Za-z0-9_-])(?:(?:AKIA|ASIA)[A-Z0-9]{16}|gh[pousr]_[A-Za-z0-9]{36}|xox[abprs]-[0-9A-Za-z-]{10,72})(?![A-Za-z0-9_-])",
}
#: Cheap conditions that a text with a match meets.
_HINTS = {
    "email": lambda t: F.contains(t, F.lit("@")),
    "ip": lambda t: t.rlike(r"[0-9]\.[0-9]++\.[0-9]++\.[0-9]"),
    "card": lambda t: t.rlike(r"[0-9](?:[ -]?[0-9]){15}"),
    "phone": lambda t: F.contains(t, F.lit("+")),
    "key": lambda t: t.rlike(r"AKIA|ASIA|gh[pousr]_|xox[abprs]-"),
}
_CONTEXT = r"(?<![A-Za-z0-9_])[A-Za-z_][A-Za-z_-]{1,30}+[ \t]{0,3}+[:=#][ \t]{0,3}+[\"']?+[A-Za-z0-9+][A-Za-z0-9@._+/-]{5,}+"
_CONTEXT_HINT = r"[A-Za-z_][ \t]{0,3}[:=#][ \t]{0,3}[\"']?[A-Za-z0-9+]"
_CONTEXT_PARTS = r"^([A-Za-z_-]+)([ \t]*[:=#][ \t]*[\"']?)(.+)$"
#: Seeds among values: base entities whole, access keys, and digests of 32 or more hexadecimal digits.
_SEED = r"^(?:[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+|[0-9]{1,3}(?:\.[0-9]{1,3}){3}|[0-9]{16,19}|\+[0-9][0-9.-]{6,}[0-9]|(?:AKIA|ASIA)[A-Z0-9]{16}|(?=[0-9a-f]*[0-9])(?=[0-9a-f]*[a-f])[0-9a-f]{32,})$"


@dataclass(frozen=True)
class Bootstrap:
    """Parameters of the search for patterns."""

    rounds: int = 4
    min_values: int = 3
    accept: float = 0.5
    prior: float = 2.0
    max_listed: int = 10_000


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]+", "")


def _luhn(digits: Column) -> Column:
    back = F.reverse(digits)

    def term(i: Column) -> Column:
        d = F.substr(back, i + 1, F.lit(1)).cast("int")
        return F.when(i % 2 == 0, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))

    places = F.sequence(F.lit(0), F.length(digits) - 1)
    return F.aggregate(F.transform(places, term), F.lit(0), lambda a, x: a + x) % 10 == 0


def _holds(kind: str, found: Column) -> Column:
    """Whether a match of the form is kept."""
    if kind == "ip":
        parts = F.transform(F.split(found, r"\."), lambda p: F.regexp_replace(p, "^0+(?=[0-9])", ""))
        return F.forall(parts, lambda p: (F.length(p) < 3) | ((F.length(p) == 3) & (p <= "255")))
    if kind == "card":
        d = _digits(found)
        return F.when(F.length(d).between(16, 19), _luhn(d)).otherwise(False)
    if kind == "phone":
        return F.length(_digits(found)).between(8, 15)
    return F.lit(True)


def _pattern(kind: str) -> str:
    return _CONTEXT if kind == "context" else PATTERNS[kind]


def _hint(kind: str, text: Column) -> Column:
    return text.rlike(_CONTEXT_HINT) if kind == "context" else _HINTS[kind](text)


def _cut(df: DataFrame, text: str, kind: str) -> DataFrame:
    """Add the matches ``_m`` and the pieces ``_p`` between them; both empty without a hint."""
    none = F.expr("cast(array() as array<string>)")
    t, pattern = F.col(text), F.lit(_pattern(kind))
    hint = _hint(kind, t)
    return df.withColumns({"_m": F.when(hint, F.regexp_extract_all(t, pattern, F.lit(0))).otherwise(none), "_p": F.when(hint, F.split(t, _pattern(kind), -1)).otherwise(none)})


def _accepted(found: Column, accepted: list[str] | DataFrame) -> Column:
    """Whether the context of a keyed value is an accepted one and the value has a digit."""
    context = _context_of(found)
    known = context.isin(accepted) if isinstance(accepted, list) else F.array_contains(F.col("_ok"), context)
    return known & F.regexp_extract(found, _CONTEXT_PARTS, 3).rlike("[0-9]")


def _listed(accepted: list[str] | DataFrame, settings: Bootstrap) -> list[str] | DataFrame:
    """Accepted contexts as a list where they are few; a larger table stays as it is."""
    if isinstance(accepted, list):
        return accepted
    some = [r["context"] for r in accepted.select("context").limit(settings.max_listed + 1).collect()]
    return sorted(some) if len(some) <= settings.max_listed else accepted


def _join_accepted(df: DataFrame, accepted: list[str] | DataFrame) -> DataFrame:
    """With a table of contexts, add ``_ok``: those of them that stand in ``_t``."""
    if isinstance(accepted, list):
        return df
    rows = written(df.withColumn("_row", F.monotonically_increasing_id()))
    met = _cut(rows.filter(_hint("context", F.col("_t"))).select("_row", "_t"), "_t", "context").select("_row", F.explode("_m").alias("f"))
    held = met.select("_row", _context_of(F.col("f")).alias("context")).distinct().join(accepted.select("context"), "context")
    return rows.join(held.groupBy("_row").agg(F.collect_set("context").alias("_ok")), "_row", "left").withColumn("_ok", F.coalesce("_ok", F.expr("cast(array() as array<string>)"))).drop("_row")


def _context_of(found: Column) -> Column:
    return F.lower(F.concat(F.regexp_extract(found, _CONTEXT_PARTS, 1), F.regexp_replace(F.regexp_extract(found, _CONTEXT_PARTS, 2), r"[ \t]+", "")))


def _value_of(found: Column) -> Column:
    """The value behind a context, without the full stop of a sentence."""
    return F.regexp_replace(F.regexp_extract(found, _CONTEXT_PARTS, 3), r"[.+/@-]+$", "")


def _form_of(value: Column) -> Column:
    """Character class and length (all long values alike): values of one form are one instance of the graph."""
    kind = (
        F.when(value.rlike("^[0-9]+$"), "digits")
        .when(value.rlike("^[0-9a-f]+$"), "hex")
        .when(value.rlike("^[A-Z0-9]+$"), "upper")
        .when(value.rlike("^[a-z0-9]+$"), "lower")
        .when(value.rlike("^[A-Za-z0-9_+/-]+$"), "mixed")
        .when(F.contains(value, F.lit("@")), "address")
        .otherwise("dotted")
    )
    size = F.when(F.length(value) < 16, F.length(value).cast("string")).otherwise("long")
    return F.concat(kind, F.lit(":"), size)


def patterns(df: DataFrame, text: str = "text", settings: Bootstrap = Bootstrap()) -> DataFrame:
    """(context): the contexts accepted as patterns.

    Seeds score 1.  In each round a pattern gets the mean score of its values, weighted
    and drawn towards 0 by ``prior`` further values, and a form that is no seed the mean
    score of its patterns.  The round tables are small and lie in the checkpoint folder.
    """
    texts = df.select(text_or_empty(text).alias("_t"))
    found = _cut(texts.filter(_hint("context", F.col("_t"))), "_t", "context").select(F.explode("_m").alias("f"))
    values = found.select(_context_of(F.col("f")).alias("context"), _value_of(F.col("f")).alias("value")).filter(F.col("value").rlike("[0-9]") & (F.length("value") >= 6))
    met = values.groupBy("context", _form_of(F.col("value")).alias("form"), F.col("value").rlike(_SEED).alias("seed")).agg(F.count("*").alias("n"))
    counted = cut_lineage(met)
    sizes = counted.groupBy("context").agg(F.sum("n").alias("all")).filter(F.col("all") >= settings.min_values)
    graph = cut_lineage(counted.join(sizes.select("context"), "context", "left_semi"))
    form_size = graph.groupBy("form").agg(F.sum("n").alias("form_n"), F.sum(F.when(F.col("seed"), F.col("n")).otherwise(0)).alias("seeds"))
    forms = form_size.select("form", (F.col("seeds") / F.col("form_n")).alias("score"))
    scores = None
    for _ in range(settings.rounds):
        scored = graph.join(forms, "form").withColumn("score", F.when(F.col("seed"), 1.0).otherwise(F.col("score")))
        scores = scored.groupBy("context").agg((F.sum(F.col("n") * F.col("score")) / (F.sum("n") + settings.prior)).alias("p"))
        scores = cut_lineage(scores)
        back = graph.join(scores, "context").withColumn("p", F.when(F.col("seed"), 1.0).otherwise(F.col("p")))
        forms = back.groupBy("form").agg((F.sum(F.col("n") * F.col("p")) / F.sum("n")).alias("score"))
    return scores.filter(F.col("p") >= settings.accept).select("context")


def bootstrap(df: DataFrame, text: str = "text", settings: Bootstrap = Bootstrap()) -> list[str]:
    """The accepted contexts as a sorted list, for those who want to look at them."""
    return sorted(r["context"] for r in patterns(df, text, settings).collect())


def find(df: DataFrame, text: str = "text", accepted: list[str] | DataFrame | None = None, settings: Bootstrap = Bootstrap()) -> DataFrame:
    """Add ``pii``, an array of (kind, start, end) in code points, end exclusive.

    Spans of base kinds are the leftmost non-overlapping matches that pass their check, by
    kind and start; ``key`` and ``context`` spans follow and overlap none of them.
    ``accepted`` are patterns found earlier; otherwise they are found on ``df``.  A
    null or empty text gives an empty array; a column of ``df`` named ``pii`` gives way.
    Conditions on the result are not pushed below it: choose rows before.
    """
    if accepted is None:
        accepted = patterns(df, text, settings)
    accepted = _listed(accepted, settings)
    none = F.expr("cast(array() as array<struct<kind:string,start:bigint,end:bigint>>)")
    kinds = KINDS[:5] if accepted == [] else KINDS
    out = df.withColumn("_t", text_or_empty(text))
    for kind in kinds:
        if kind == "context":
            out = _join_accepted(out, accepted)
        out = _cut(out, "_t", kind)
        # the n-th match starts behind n pieces and the n - 1 matches before it
        steps = F.transform(F.col("_m"), lambda m, i: (F.length(F.get(F.col("_p"), i)) + F.when(i > 0, F.length(F.get(F.col("_m"), F.greatest(i - 1, F.lit(0))))).otherwise(0)).cast("long"))
        out = out.withColumn("_s", F.when(F.size("_m") > 0, steps)).withColumn("_s", F.when(F.size("_m") > 0, running_sums(F.col("_s"))))
        if kind == "context":
            ok = lambda m: _accepted(m, accepted)
            start = lambda m, i: F.get(F.col("_s"), i) + F.length(m) - F.length(F.regexp_extract(m, _CONTEXT_PARTS, 3))
            length = lambda m: F.length(_value_of(m))
        else:
            ok = lambda m, k=kind: _holds(k, m)
            start = lambda m, i: F.get(F.col("_s"), i)
            length = F.length
        every = F.transform(
            F.col("_m"), lambda m, i: F.when(ok(m), F.struct(F.lit(kind).alias("kind"), start(m, i).cast("long").alias("start"), (start(m, i) + length(m)).cast("long").alias("end")))
        )
        out = out.withColumn(f"_{kind}", F.when(F.size("_m") > 0, F.filter(every, lambda s: s.isNotNull())).otherwise(none)).drop("_m", "_p", "_s")
    base = F.concat(*[F.col(f"_{k}") for k in BASE_KINDS])
    out = out.withColumn("_base", base)
    clear = lambda spans, taken: F.when(F.size(spans) > 0, F.filter(spans, lambda s: ~F.exists(taken, lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])))).otherwise(none)
    out = out.withColumn("_more", F.concat(F.col("_base"), clear(F.col("_key"), F.col("_base"))))
    spans = F.concat(F.col("_more"), clear(F.col("_context"), F.col("_more"))) if kinds == KINDS else F.col("_more")
    return replace_columns(out, {"pii": settled(spans)}).drop("_t", "_ok", "_base", "_more", *[f"_{k}" for k in KINDS])


def redact(df: DataFrame, text: str = "text", accepted: list[str] | DataFrame | None = None, settings: Bootstrap = Bootstrap()) -> DataFrame:
    """``df`` with every span in ``text`` replaced by its kind in brackets; null stays null.

    Kinds are replaced one after the other, in the order of ``KINDS``; brackets and
    letters of a replacement are never part of a later match.  Conditions on the result
    are not pushed below it: choose rows before.
    """
    if accepted is None:
        accepted = patterns(df, text, settings)
    accepted = _listed(accepted, settings)
    out = replace_columns(df, {"_t": F.col(f"`{text}`")}).drop(text)
    for kind in KINDS[:5] if accepted == [] else KINDS:
        if kind == "context":
            out = _join_accepted(out, accepted)
        out = _cut(out, "_t", kind)
        mark = f"[{kind.upper()}]"
        if kind == "context":
            put = lambda m: F.when(_accepted(m, accepted), F.concat(F.substring(m, F.lit(1), F.length(m) - F.length(F.regexp_extract(m, _CONTEXT_PARTS, 3))), F.lit(mark), F.substring(F.regexp_extract(m, _CONTEXT_PARTS, 3), F.length(_value_of(m)) + 1, F.length(m)))).otherwise(m)
        else:
            put = lambda m, k=kind, w=mark: F.when(_holds(k, m), F.lit(w)).otherwise(m)
        joined = F.array_join(F.transform(F.col("_p"), lambda p, i: F.concat(p, F.when(i < F.size("_m"), put(F.get(F.col("_m"), i))).otherwise(""))), "")
        out = out.withColumn("_t", settled(F.when(F.size("_m") > 0, joined).otherwise(F.col("_t")))).drop("_m", "_p")
    return replace_columns(out, {text: F.col("_t")}).select(*[F.col(f"`{c}`") for c in df.columns])
