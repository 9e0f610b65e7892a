"""Personal data (DataFrame functions only).

Regular expressions propose spans, checksums (Luhn, mod 97) confirm them, and words
near a span move its score. The four base kinds are always reported; kinds that the
method adds need a score of at least ``threshold``.

Matches come from ``regexp_extract_all`` and the gaps between them from ``split`` with
the same pattern, so positions are running sums of lengths in code points; no marker
is put into the text. Patterns are written so that each text is scanned once: a match
can only begin where a run begins or the last match ended, and no group is repeated
without bound (a repeated group makes the regex engine recurse).

Defined cases: null is the empty text (no spans, digest of the empty string); a text
of any length is searched whole; repeated rows give repeated results; other columns
pass through unless an output column has their name.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import hidden, let, replaced

#: A separator between two digits becomes this mark; the text's own marks are replaced first. One code point for one.
MARK = "\x01"
#: Characters before and after a span that may hold context words.
NEAR = 48
#: Spans of one text are placed in blocks of this many: running sums cost O(n * BLOCK) at most.
BLOCK = 256


@dataclass(frozen=True)
class Kind:
    """``valid`` confirms a value; ``score`` is what a confirmed value starts with, context adds ``boost``."""

    name: str
    pattern: str
    hint: str  # a cheap expression that each match implies
    valid: Callable[[Column], Column]
    score: float
    boost: float
    context: str  # case-insensitive words
    joined: bool = False  # search the text with its digit separators marked


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(value: Column) -> Column:
    """Luhn's checksum over the digits of ``value``, doubled from the right."""
    d = F.reverse(_digits(value))
    at = F.sequence(F.lit(1), F.char_length(d))

    def add(total: Column, i: Column) -> Column:
        x = F.substring(d, i, F.lit(1)).cast("int") * F.when(i % 2 == 0, 2).otherwise(1)
        return total + F.when(x > 9, x - 9).otherwise(x)

    return F.aggregate(at, F.lit(0), add) % 10 == 0


def mod97(value: Column) -> Column:
    """Checksum of international account numbers: first four characters moved last, letters as 10..35."""
    v = F.upper(F.regexp_replace(value, "[^0-9A-Za-z]", ""))
    v = F.concat(F.substr(v, F.lit(5)), F.substr(v, F.lit(1), F.lit(4)))

    def add(rest: Column, i: Column) -> Column:
        code = F.ascii(F.substring(v, i, F.lit(1)))
        return F.when(code >= 65, (rest * 100 + code - 55) % 97).otherwise((rest * 10 + code - 48) % 97)

    return F.aggregate(F.sequence(F.lit(1), F.char_length(v)), F.lit(0), add) == 1


def _between(value: Column, low: int, high: int) -> Column:
    return F.char_length(_digits(value)).between(low, high)


def _ip(value: Column) -> Column:
    part = lambda x: (F.char_length(F.ltrim(x, F.lit("0"))) <= 3) & (F.right(x, F.lit(9)).cast("int") <= 255)
    return F.forall(F.split(value, "\\."), part)


LOCAL = "A-Za-z0-9._%+-"
BASE = (
    Kind("email", rf"(?:\G|(?<![{LOCAL}]))[{LOCAL}]++@[A-Za-z0-9-]++\.[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)*+", "@", lambda v: F.lit(True), 0.9, 0.1, "mail|contact|courriel|correo"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]\.[0-9]", _ip, 0.6, 0.3, "\\bip\\b|host|server|address|login"),
    Kind("card", rf"(?<![0-9{MARK}])[0-9{MARK}]{{16,37}}+(?![0-9{MARK}])", rf"[0-9{MARK}]{{16}}", lambda v: F.when(_between(v, 16, 19), luhn(v)).otherwise(False), 0.8, 0.2, "card|visa|credit|carte|karte|tarjeta", True),
    Kind("phone", r"\+[0-9][ ().0-9-]+[0-9]", r"\+[0-9]", lambda v: _between(v, 8, 15), 0.7, 0.2, "phone|call|tel|fax|mobile"),
)
ADDED = (
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}+|(?: [A-Z0-9]{4}){2,7}+(?: [A-Z0-9]{1,3})?+)(?![A-Za-z0-9])", "[A-Z]{2}[0-9]{2}", mod97, 0.9, 0.1, "iban|account|konto|compte|cuenta"),
    Kind("amex", rf"(?<![0-9{MARK}])3{MARK}?[47](?:{MARK}?[0-9]){{13}}(?![0-9{MARK}])", "3", luhn, 0.5, 0.4, "card|amex|credit|carte|karte|tarjeta", True),
    Kind("national_id", r"(?<![0-9-])(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}(?![0-9-])", "[0-9]{3}-[0-9]{2}-", lambda v: F.lit(True), 0.4, 0.4, "ssn|social|security|tax"),
    Kind("secret", r"(?<![A-Za-z0-9])(?=[a-f]*[0-9])[0-9a-f]{32,128}+(?![A-Za-z0-9])", "[0-9a-f]{32}", lambda v: F.lit(True), 0.3, 0.5, "token|secret|passw|api.?key|credential"),
)


def _ends(width: Column) -> Column:
    """Running sums of an array, block by block: blocks are summed, then each is run through from its start."""
    zero = F.lit(0)
    blocks = F.sequence(zero, F.ceil(F.size(width) / F.lit(BLOCK)).cast("int") - 1)
    block = lambda i: F.slice(width, i * BLOCK + 1, F.lit(BLOCK))

    def running(a: Column, start: Column) -> Column:
        begin = F.struct(start.alias("at"), F.array().cast("array<int>").alias("ends"))
        return F.aggregate(
            a, begin, lambda s, w: F.struct((s["at"] + w).alias("at"), F.concat(s["ends"], F.array(s["at"] + w)).alias("ends")), lambda s: s["ends"]
        )

    totals = F.transform(blocks, lambda i: F.aggregate(block(i), zero, lambda t, x: t + x))
    return let(
        F.concat(F.array(zero), running(totals, zero)),
        lambda starts: F.flatten(F.transform(blocks, lambda i: running(block(i), F.get(starts, i)))),
    )


def _placed(gaps: Column, found: Column, kind: Kind) -> Column:
    """Array of spans from the n + 1 gaps and n matches, without those that fail the check."""

    def rows(gaps: Column, found: Column) -> Column:
        width = F.zip_with(F.slice(gaps, F.lit(1), F.size(found)), found, lambda g, v: F.char_length(g) + F.char_length(v))
        ends = let(width, _ends)
        return F.arrays_zip(ends.alias("end"), found.alias("value"), F.slice(gaps, F.lit(1), F.size(found)).alias("left"), F.slice(gaps, F.lit(2), F.size(found)).alias("right"))

    def span(x: Column) -> Column:
        around = F.concat_ws(" ", F.right(x["left"], F.lit(NEAR)), F.left(x["right"], F.lit(NEAR)))
        return F.struct(
            F.lit(kind.name).alias("kind"),
            (x["end"] - F.char_length(x["value"])).alias("start"),
            x["end"].alias("end"),
            F.translate(x["value"], MARK, " ").alias("value"),
            (F.lit(kind.score) + F.when(around.rlike(f"(?i){kind.context}"), F.lit(kind.boost)).otherwise(F.lit(0.0))).alias("score"),
        )

    placed = let(F.struct(gaps.alias("gaps"), found.alias("found")), lambda s: rows(s["gaps"], s["found"]))
    return F.transform(F.filter(placed, lambda x: kind.valid(x["value"])), span)


SPAN = "struct<kind:string,start:int,end:int,value:string,score:double>"


def pii_spans(docs: DataFrame, text: str = "text", threshold: float = 0.7, kinds: tuple[Kind, ...] = BASE + ADDED) -> DataFrame:
    """``docs`` with ``pii``, an array of spans (kind, start, end, value, score) by kind as listed, then start."""
    p = hidden(docs, "cm_")
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    some = body.rlike("[0-9@]")
    rows = docs.withColumn(f"{p}text", F.when(some, body))
    # Two steps: the lookbehind sees digits only, so separators between digits are all marked.
    marked = F.regexp_replace(F.translate(F.col(f"{p}text"), MARK, "?"), "(?<=[0-9])[ -](?=[0-9])", MARK)
    marked = F.when(F.col(f"{p}text").contains(MARK) | F.col(f"{p}text").rlike("[0-9][ -][0-9]"), marked).otherwise(F.col(f"{p}text"))
    rows = rows.withColumn(f"{p}joined", marked)
    for k in kinds:
        col = F.col(f"{p}joined" if k.joined else f"{p}text")
        rows = rows.withColumn(f"{p}found", F.when(col.rlike(k.hint), F.regexp_extract_all(col, F.lit(k.pattern), F.lit(0))))
        spans = F.when(F.size(f"{p}found") > 0, _placed(F.split(col, k.pattern, -1), F.col(f"{p}found"), k))
        if k not in BASE:
            spans = F.filter(spans, lambda x: x["score"] >= threshold)
        rows = rows.withColumn(f"{p}{k.name}", F.coalesce(spans, F.array().cast(f"array<{SPAN}>"))).drop(f"{p}found")
    out = replaced(rows, pii=F.flatten(F.array(*[F.col(f"{p}{k.name}") for k in kinds])))
    return out.drop(*[c for c in out.columns if c.startswith(p)])


def span_text(spans: Column) -> Column:
    """``kind:start:end`` of each span, comma-joined."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def base_digest(spans: Column) -> Column:
    names = [k.name for k in BASE]
    return F.sha2(span_text(F.filter(spans, lambda x: x["kind"].isin(*names))), 256)


def count_of(spans: Column, kind: str) -> Column:
    return F.size(F.filter(spans, lambda x: x["kind"] == kind)).cast("long")


def redact(docs: DataFrame, text: str = "text", threshold: float = 0.7) -> DataFrame:
    """The same rows with each span's value replaced by its kind in brackets, longest values first."""
    rows = pii_spans(docs, text, threshold)
    longest = F.array_sort(F.transform("pii", lambda x: F.struct((-F.char_length(x["value"])).alias("n"), x["value"].alias("value"), x["kind"].alias("kind"))))
    body = F.aggregate(longest, F.coalesce(F.col(f"`{text}`"), F.lit("")), lambda t, x: F.replace(t, x["value"], F.concat(F.lit("["), x["kind"], F.lit("]"))))
    return replaced(rows, **{text: body})
