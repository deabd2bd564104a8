"""Personal data found by patterns, confirmed by checks, weighed by context.

Patterns propose spans; octet bounds, digit counts, Luhn and mod-97 confirm
them; words near a span move its score, and spans of kinds beside the base ones
stand from a least score: a run of letters and digits alone is no secret, one
beside "token" is. Everything is built-in SQL functions: the pieces between the
matches of a pattern give the places of the matches.

Patterns are written so that each run of characters is entered once: a
lookbehind (or the end of the match before) anchors the start, and nothing
repeats a group without bound, so long texts neither backtrack nor deepen the
matcher's stack.

Edge cases: null and empty texts have no spans; places are code points, end
exclusive; rows repeat as often as the input repeats them; an empty table
gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Characters of context on either side.
CONTEXT = 48
#: Kinds in the order that breaks ties of start; the first four are kept whatever their score.
KINDS = ("email", "ip", "card", "phone", "iban", "ssn", "key", "secret")
BASE = KINDS[:4]


@dataclass(frozen=True)
class Kind:
    name: str
    gate: str | tuple[str, ...]  # a cheap pattern that every text with a span satisfies, or strings of which it holds one
    pattern: str
    score: float
    near: str  # words that raise the score


_D = "[A-Za-z0-9-]"
_L = "[A-Za-z0-9._%+-]"
_T = "[A-Za-z0-9_-]"
PATTERNS = (
    Kind("email", ("@",), rf"(?:\G|(?<!{_L})){_L}++@(?={_D}++\.{_D})[A-Za-z0-9.-]*?(?=\.\.|\.?(?![A-Za-z0-9.-]))", 0.8, "mail|contact|write|reach"),
    Kind("ip", r"[0-9]\.[0-9]", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", 0.6, "ip|address|host|server|login"),
    Kind("card", r"[0-9][ -]?[0-9][ -]?[0-9][ -]?[0-9]", r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){13,18}(?![ -]?[0-9])", 0.7, "card|visa|credit|payment|number"),
    Kind("phone", r"\+[0-9]", r"\+[0-9][ ().0-9-]+[0-9]", 0.6, "phone|call|tel|mobile|fax"),
    Kind("iban", "[A-Z]{2}[0-9]{2}", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])", 0.7, "iban|bank|account|konto|cuenta|compte"),
    Kind("ssn", "[0-9]{3}-[0-9]{2}-[0-9]{4}", r"(?<![0-9-])(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}(?![0-9-])", 0.4, "ssn|social|security|tax"),
    Kind("key", ("AKIA", "ghp_", "gho_", "ghu_", "ghs_", "ghr_", "xox", "PRIVATE KEY", "eyJ"), rf"-----BEGIN [A-Z ]{{0,20}}PRIVATE KEY-----|(?<!{_T})(?:AKIA[0-9A-Z]{{16}}|gh[pousr]_[A-Za-z0-9]{{36,}}+|xox[abprs]-[A-Za-z0-9-]{{10,}}+|eyJ{_T}{{8,}}+\.eyJ{_T}{{8,}}+\.{_T}++)(?!{_T})", 0.9, "key|token|secret"),
    Kind("secret", f"(?<!{_T}){_T}{{32}}", rf"(?<!{_T})(?={_T}{{0,64}}[0-9]){_T}{{32,}}+", 0.35, "token|secret|password|passwd|pwd|api|auth|bearer|credential|key"),
)
#: Spans of other kinds stand from this score.
LEAST_SCORE = 0.5


def digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def _characters(s: Column) -> Column:
    return F.filter(F.split(s, ""), lambda c: c != "")


def luhn(s: Column) -> Column:
    """Whether the digits of ``s`` satisfy the Luhn check."""
    def weight(c: Column, i: Column) -> Column:
        d = c.cast("int")
        return F.when(i % 2 == 0, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))

    total = F.aggregate(F.transform(_characters(F.reverse(digits(s))), weight), F.lit(0), lambda a, x: a + x)
    return total % 10 == 0


def mod97(s: Column) -> Column:
    """Whether an account number satisfies the mod-97 check."""
    bare = F.replace(s, F.lit(" "), F.lit(""))
    turned = F.concat(F.substring(bare, 5, 64), F.substring(bare, 1, 4))

    def step(a: Column, c: Column) -> Column:
        v = F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
        return (a * F.when(v > 9, 100).otherwise(10) + v) % 97

    return F.aggregate(_characters(turned), F.lit(0), step) == 1


def confirmed(kind: str, hit: Column) -> Column:
    n = F.length(digits(hit))
    if kind == "ip":
        part = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
        return hit.rlike(rf"^{part}(?:\.{part}){{3}}$")
    if kind == "card":
        return luhn(hit)
    if kind == "phone":
        return n.between(10, 15)
    if kind == "iban":
        return mod97(hit)
    return F.lit(True)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row of ``docs``: doc_id and ``found``, an array of (start, kind_no, end, kind, score) by place."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    none = F.array().cast("array<string>")
    for k in PATTERNS:
        gate = F.col("text").rlike(k.gate) if isinstance(k.gate, str) else reduce(lambda a, b: a | b, (F.col("text").contains(x) for x in k.gate))
        rows = rows.withColumn(f"hits_{k.name}", F.when(gate, F.regexp_extract_all(F.col("text"), F.lit(k.pattern), F.lit(0))).otherwise(none))
    rows = rows.withColumns({f"gaps_{k.name}": F.when(F.size(f"hits_{k.name}") > 0, F.split(F.col("text"), k.pattern, -1)).otherwise(none) for k in PATTERNS}).drop("text")

    def starts(k: Kind) -> Column:
        moves = F.zip_with(F.col(f"hits_{k.name}"), F.slice(F.col(f"gaps_{k.name}"), F.lit(1), F.size(f"hits_{k.name}")), lambda h, g: F.struct(F.char_length(g).alias("gap"), F.char_length(h).alias("n")))
        begin = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("starts"))
        return F.aggregate(
            moves, begin,
            lambda a, m: F.struct((a["at"] + m["gap"] + m["n"]).alias("at"), F.concat(a["starts"], F.array(a["at"] + m["gap"])).alias("starts")),
            lambda a: a["starts"],
        )

    rows = rows.withColumns({f"at_{k.name}": F.when(F.size(f"hits_{k.name}") > 0, starts(k)).otherwise(F.array().cast("array<int>")) for k in PATTERNS})

    def spans(k: Kind) -> Column:
        hits, gaps, at = F.col(f"hits_{k.name}"), F.col(f"gaps_{k.name}"), F.col(f"at_{k.name}")

        def one(h: Column, i: Column) -> Column:
            near = F.lower(F.concat(F.right(gaps[i], F.lit(CONTEXT)), F.lit(" "), F.left(gaps[i + 1], F.lit(CONTEXT))))
            lift = F.when(near.rlike(rf"\b(?:{k.near})"), F.lit(0.2)).otherwise(F.lit(0.0))
            return F.struct(
                at[i].cast("long").alias("start"), F.lit(KINDS.index(k.name)).alias("kind_no"), (at[i] + F.char_length(h)).cast("long").alias("end"),
                F.lit(k.name).alias("kind"), F.round(F.lit(k.score) + lift, 2).alias("score"), confirmed(k.name, h).alias("ok"),
            )

        return F.filter(F.transform(hits, one), lambda s: s["ok"] & (F.lit(k.name in BASE) | (s["score"] >= LEAST_SCORE)))

    return rows.select("doc_id", F.array_sort(F.concat(*[spans(k) for k in PATTERNS])).alias("found"))


def only(found: str, kind: str) -> Column:
    """The spans of one kind."""
    return F.filter(found, lambda s: s["kind"] == kind)


def scored(found: Column) -> Column:
    """The scores of the spans, in their order, comma-joined; two decimals."""
    return F.array_join(F.transform(found, lambda s: F.format_string("%.2f", s["score"])), ",")


def listed(found: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(found, lambda s: F.concat(s["kind"], F.lit(":"), s["start"].cast("string"), F.lit(":"), s["end"].cast("string"))), ",")
