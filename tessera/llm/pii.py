"""Personal data by pattern, checksum and context, in column expressions only.

Patterns propose spans; Luhn and mod-97 confirm cards and account numbers; words nearby raise the score. Positions come
from the lengths of what lies between the matches, so nothing leaves the row that it is found in.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tessera.llm.native import between, chunks, let, running, running_highest

#: Code points before a span in which context words count.
CONTEXT = 48
#: Matches and gaps before a gap that can lie within CONTEXT of its end: a match has two code points at least.
NEAR_PIECES = CONTEXT // 2
#: Code points of the pieces that a text is cut into for replacing spans.
PIECE = 4096
#: Spans of the kinds that the method adds need this score.
ADDED_SCORE = 0.75


def digits_of(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def between_digits(low: int, high: int) -> Callable[[Column], Column]:
    return lambda value: F.length(digits_of(value)).between(low, high)


def luhn(value: Column) -> Column:
    """Whether the digits of the value pass the Luhn check."""

    def step(total: Column, i: Column, digits: Column) -> Column:
        digit = F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
        return total + F.when(i % 2 == 0, digit).otherwise(2 * digit - F.when(digit > 4, 9).otherwise(0))

    return let(digits_of(value), lambda d: F.aggregate(F.sequence(F.lit(0), F.length(d) - 1), F.lit(0), lambda a, i: step(a, i, d)) % 10 == 0)


def mod_97(value: Column) -> Column:
    """Whether an account number, spaces aside, leaves 1 modulo 97 with its head moved to the end and letters as 10 to 35."""
    compact = F.regexp_replace(value, " ", "")
    turned = lambda c: F.concat(F.substring(c, F.lit(5), F.length(c)), F.substring(c, 1, 4))
    worth = lambda x: F.when(x <= 57, x - 48).otherwise(x - 55)
    rest = lambda t: F.aggregate(F.sequence(F.lit(1), F.length(t)), F.lit(0), lambda a, i: let(F.ascii(F.substring(t, i, F.lit(1))), lambda x: (a * F.when(x <= 57, 10).otherwise(100) + worth(x)) % 97))
    return let(compact, lambda c: F.length(c).between(15, 34) & let(turned(c), rest).eqNullSafe(1))


def small_parts(value: Column) -> Column:
    """Whether every part between dots is at most 255, however long it is written."""
    plain = F.transform(F.split(value, r"\."), lambda p: F.regexp_replace(p, "^0+(?=[0-9])", ""))
    return F.forall(plain, lambda p: (F.length(p) <= 3) & (F.substring(p, 1, 3).cast("int") <= 255))


def varied(value: Column) -> Column:
    """Whether a key is of letters and digits and of eight different signs at least, as a random one nearly always is."""
    return value.rlike("[0-9]") & value.rlike("[A-Za-z]") & (F.size(F.array_distinct(F.split(value, ""))) >= 8)


@dataclass(frozen=True)
class Kind:
    """A pattern, a cheaper one that any text with a match also matches, the check of a match, its score and words near it."""

    name: str
    pattern: str
    gate: str
    check: Callable[[Column], Column]
    score: float
    words: str


# The kinds, the four base ones first. Possessive repeats only save the engine from trying what can't match.
BASE = (
    Kind("email", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)++", "@", lambda v: F.lit(True), 0.8, "mail|contact|write|address"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]+\.[0-9]+\.[0-9]+", r"[0-9]\.[0-9]+\.[0-9]+\.[0-9]", small_parts, 0.7, "ip|host|server|address"),
    Kind("card", r"[0-9](?:[\x20-]?[0-9])++", r"[0-9](?:[\x20-]?[0-9]){13}", lambda v: between_digits(14, 19)(v) & luhn(v), 0.9, "card|visa|credit|payment"),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]", between_digits(10, 15), 0.7, "phone|tel|call|mobile|fax"),
)
ADDED = (
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])", r"[A-Z]{2}[0-9]{2}\x20?[A-Z0-9]{4}", mod_97, 0.9, "iban|account|bank"),
    Kind("secret", r"(?<![A-Za-z0-9])(?:[0-9a-fA-F]{32,64}|AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20,64})(?![A-Za-z0-9])", r"[0-9a-fA-F]{32}|AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20}", varied, 0.6, "token|secret|key|password|passwd|credential|api"),
    Kind("ssn", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", r"[0-9]{3}-[0-9]{2}-[0-9]{4}", lambda v: ~v.rlike("^(000|666|9..)|-00-|-0000$"), 0.6, "ssn|social security|taxpayer"),
)


def proposals(text: Column, kind: Kind) -> Column:
    """Matches and what lies between them, or null if there is none."""
    gated = F.when(text.rlike(kind.gate), text)
    return F.when(gated.isNotNull(), F.struct(F.regexp_extract_all(gated, F.lit(kind.pattern), F.lit(0)).alias("found"), F.split(gated, kind.pattern, -1).alias("gaps")))


def located(text: Column, kind: Kind, order: int, hits: Column) -> Column:
    """Checked spans of a kind: start in code points, order, end, kind, score, value; so they sort by start, then kind."""
    steps = F.transform(hits["found"], lambda m, i: F.length(m) + F.length(F.get(hits["gaps"], i)))
    gap = lambda i: F.get(hits["gaps"], i)

    def near(i: Column) -> Column:
        """What stands before the match, from the pieces between the matches, so that the text isn't walked for each of them."""
        low = F.greatest(i - NEAR_PIECES, F.lit(0))
        pieces = F.zip_with(F.slice(hits["gaps"], low + 1, i - low), F.slice(hits["found"], low + 1, i - low), lambda g, m: F.concat(g, m))
        whole = F.when(F.length(gap(i)) >= CONTEXT, gap(i)).otherwise(F.concat(F.array_join(pieces, ""), gap(i)))
        return F.lower(F.right(whole, F.lit(CONTEXT)))

    spans = let(
        running(steps),
        lambda before: F.transform(
            hits["found"],
            lambda m, i: let(
                F.get(before, i) + F.length(gap(i)),
                lambda start: F.struct(start.alias("start"), F.lit(order).alias("order"), (start + F.length(m)).alias("end"), F.lit(kind.name).alias("kind"), m.alias("value"), i.alias("i")),
            ),
        ),
    )
    scored = lambda s: F.struct(s["start"], s["order"], s["end"], s["kind"], F.least(F.lit(1.0), F.lit(kind.score) + F.when(near(s["i"]).rlike(rf"\b(?:{kind.words})"), 0.2).otherwise(0.0)).alias("score"), s["value"])
    return F.transform(F.filter(spans, lambda s: kind.check(s["value"])), scored)


SPAN = "array<struct<start:int,order:int,end:int,kind:string,score:double,value:string>>"


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Id, the columns to keep, the text (a null one as empty), ``base`` and ``spans``: arrays of spans by start and kind.

    ``base`` has the four base kinds, ``spans`` those and the added kinds. Repeated rows stay as they are; a row without
    spans has empty arrays; other columns aren't read.
    """
    kinds = [*enumerate(BASE), *enumerate(ADDED, len(BASE))]
    text = F.col("__text")
    rows = docs.select(F.col(id_col), *keep, F.coalesce(F.col(text_col), F.lit("")).alias("__text"))
    rows = rows.select("*", *(proposals(text, k).alias(f"__{k.name}") for _, k in kinds))
    rows = rows.select(id_col, *keep, "__text", *(F.when(F.size(F.col(f"__{k.name}")["found"]) > 0, located(text, k, i, F.col(f"__{k.name}"))).cast(SPAN).alias(f"__{k.name}") for i, k in kinds))
    none = F.array().cast(SPAN)
    some = lambda ks: F.concat(*(F.coalesce(F.col(f"__{k.name}"), none) for k in ks))
    rows = rows.select(id_col, *keep, "__text", F.array_sort(some(BASE)).alias("base"), F.filter(some(ADDED), lambda s: s["score"] >= ADDED_SCORE).alias("__added"))
    spans = F.when(F.size("__added") == 0, F.col("base")).otherwise(F.array_sort(F.concat("base", "__added")))
    return rows.select(id_col, *keep, F.col("__text").alias("found_text"), "base", spans.alias("spans"))


def listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def pii_digest(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, base_sha256 and spans."""
    found = find_pii(docs)
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    counts = [count(k.name) for k in BASE]
    return found.select("doc_id", *counts, F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))


def redacted(text: Column, spans: Column) -> Column:
    """The text with every span replaced by its kind in capitals and angle brackets; spans that overlap become one, of the first's kind."""

    def replaced(x: Column) -> Column:
        """``x`` holds the text's pieces and for each span how far those before it reach."""
        marked = F.transform(
            spans,
            lambda s, i: let(F.get(x["reach"], i), lambda r: F.when((i > 0) & (s["start"] < r), F.lit("")).otherwise(F.concat(between(x["pieces"], PIECE, r, s["start"]), F.lit("<"), F.upper(s["kind"]), F.lit(">")))),
        )
        end = F.array_max(F.transform(spans, lambda s: s["end"]))
        return F.concat(F.array_join(marked, ""), between(x["pieces"], PIECE, end, F.length(text)))

    held = F.struct(chunks(text, PIECE).alias("pieces"), running_highest(F.transform(spans, lambda s: s["end"])).alias("reach"))
    return F.when(F.size(spans) == 0, text).otherwise(let(held, replaced))
