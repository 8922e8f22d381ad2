"""Personal data: patterns propose spans, checksums confirm them, context words adjust the score.

DataFrame operations only. For each kind one expression finds the matches, and ``split`` by the same pattern
gives the gaps between them, so positions (code points, end exclusive) are running sums of lengths. The
patterns are written so that a scan is linear: possessive or single-class repeats, no nested groups.

Cases: null text counts as empty; a document without spans gives zeros and empty strings; repeated rows give
repeated results; other columns are ignored by ``find`` and kept by ``redact``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LABEL = "[A-Za-z0-9-]"
LOCAL = "[A-Za-z0-9._%+-]"
#: kind -> (pattern, text that must be present). Each finds the same leftmost, non-overlapping matches as the
#: contract's pattern: a look-around ends the run where the contract's greedy group would end.
BASE = {
    "email": (rf"(?:\G|(?<!{LOCAL})){LOCAL}++@{LABEL}++\.{LABEL}[A-Za-z0-9.-]*?(?=\.(?!{LABEL})|[^A-Za-z0-9.-]|\z)", "@"),
    "ip": (r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", "."),
    "card": (r"[0-9](?=[ -]?[0-9])[0-9 -]*?(?=[ -](?![0-9])|[^0-9 -]|\z)", ""),
    "phone": (r"\+[0-9][ ().0-9-]+[0-9]", "+"),
}
#: kinds that the method adds: pattern, needed text, score without context, context words (fixed values).
ADDED = {
    "iban": (r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])", "", 0.9, "iban|account|konto|compte|cuenta"),
    "ssn": (r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "-", 0.3, "ssn|social security|tax id"),
}
SCORES = {"email": 0.9, "ip": 0.6, "card": 0.9, "phone": 0.7}
CONTEXT = {"email": "mail|contact|write to", "ip": "ip|address|server|host", "card": "card|visa|mastercard|credit|payment", "phone": "phone|tel|call|mobile|fax"}
CONTEXT_REACH = 40  # code points before a span in which context words count
CONTEXT_GAIN = 0.3
ACCEPT = 0.5
BLOCK = 128


def _scan(xs: Column) -> Column:
    """Inclusive running sums of a short array."""
    return F.aggregate(xs, F.array().cast("array<int>"), lambda acc, x: F.concat(acc, F.array((F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0)) + x).cast("int"))))


def running_sums(xs: Column) -> Column:
    """Inclusive running sums in blocks, so that the work stays near linear in the length."""
    blocks = F.transform(F.sequence(F.lit(0), ((F.size(xs) - 1) / BLOCK).cast("int")), lambda b: _scan(F.slice(xs, b * BLOCK + 1, F.lit(BLOCK))))
    ends = _scan(F.transform(blocks, lambda blk: F.element_at(blk, -1)))
    return F.flatten(F.transform(F.arrays_zip(blocks.alias("x"), ends.alias("e")), lambda z: F.transform(z["x"], lambda v: v + z["e"] - F.element_at(z["x"], -1))))


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    def add(acc, i):
        d = F.substring(digits, -i, F.lit(1)).cast("int")
        twice = d * 2
        return acc + F.when(i % 2 == 1, d).otherwise(F.when(twice > 9, twice - 9).otherwise(twice))

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add) % 10 == 0


def mod97(iban: Column) -> Column:
    """Whether an IBAN without blanks leaves remainder 1."""
    turned = F.concat(F.substring(iban, 5, 99), F.substring(iban, 1, 4))

    def step(acc, ch):
        code = F.ascii(ch)
        return F.when(code >= 65, (acc * 100 + code - 55) % 97).otherwise((acc * 10 + code - 48) % 97)

    return F.aggregate(F.split(turned, "(?!^)(?!$)"), F.lit(0), step) == 1


def confirm(kind: str, m: Column) -> Column:
    """The checksum or range test of a kind on the matched text."""
    if kind == "ip":
        octet = "0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
        return m.rlike(rf"^{octet}\.{octet}\.{octet}\.{octet}$")
    if kind == "card":
        digits = F.translate(m, " -", "")
        return F.when(F.length(digits).between(13, 19), luhn(digits)).otherwise(F.lit(False))
    if kind == "phone":
        return F.length(F.translate(m, "+ ().-", "")).between(9, 15)
    if kind == "iban":
        bare = F.translate(m, " ", "")
        return F.when(F.length(bare).between(15, 34), mod97(bare)).otherwise(F.lit(False))
    return F.lit(True)


SPAN = "array<struct<start:int,end:int,score:double>>"


def find(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns and one array<struct<start,end,score>> column per kind."""
    kinds = {k: (*v, SCORES[k], CONTEXT[k]) for k, v in BASE.items()} | ADDED
    t = F.col("__t")
    out = docs.select(*keep, F.coalesce("text", F.lit("")).alias("__t"))
    none = F.array().cast("array<string>")
    out = out.select("*", *[(F.when(F.contains(t, F.lit(need)), F.regexp_extract_all(t, F.lit(p), F.lit(0))).otherwise(none) if need else F.regexp_extract_all(t, F.lit(p), F.lit(0))).alias(f"__m_{k}") for k, (p, need, _, _) in kinds.items()])
    out = out.select("*", *[F.when(F.size(f"__m_{k}") > 0, F.transform(F.split(t, p, -1), F.length)).otherwise(F.array().cast("array<int>")).alias(f"__g_{k}") for k, (p, _, _, _) in kinds.items()])

    def steps(k):  # distance from one match's start to the next one's
        m, g = F.col(f"__m_{k}"), F.col(f"__g_{k}")
        return F.transform(m, lambda x, i: F.element_at(g, i + 1) + F.when(i == 0, F.lit(0)).otherwise(F.length(F.element_at(m, F.when(i == 0, F.lit(1)).otherwise(i)))))

    some = lambda k: F.size(f"__m_{k}") > 0
    out = out.select("*", *[F.when(some(k), steps(k)).otherwise(F.array().cast("array<int>")).alias(f"__d_{k}") for k in kinds])
    out = out.select("*", *[F.when(some(k), running_sums(F.col(f"__d_{k}"))).otherwise(F.array().cast("array<int>")).alias(f"__s_{k}") for k in kinds])

    def spans(k, base, words):
        pairs = F.zip_with(f"__m_{k}", f"__s_{k}", lambda m, s: F.struct(m.alias("m"), s.alias("s")))
        good = F.filter(pairs, lambda x: confirm(k, x["m"]))
        scored = F.transform(good, lambda x: F.struct(
            x["s"].alias("start"), (x["s"] + F.length(x["m"])).alias("end"),
            (F.lit(base) + F.when(F.lower(F.substring(t, F.greatest(x["s"] - CONTEXT_REACH, F.lit(0)) + 1, F.least(x["s"], F.lit(CONTEXT_REACH)))).rlike(rf"\b(?:{words})"), F.lit(CONTEXT_GAIN)).otherwise(0.0)).alias("score")))
        return F.when(some(k), F.filter(scored, lambda x: x["score"] >= ACCEPT) if k in ADDED else scored).otherwise(F.array().cast(SPAN))

    return out.select(*keep, "__t", *[spans(k, base, words).cast(SPAN).alias(k) for k, (_, _, base, words) in kinds.items()])


def _named(kind: str):
    return lambda x: F.concat_ws(":", F.lit(kind), x["start"].cast("string"), x["end"].cast("string"))


def _ranged(kind: str):
    return lambda x: F.struct(x["start"].alias("s"), x["end"].alias("e"), F.lit(kind).alias("k"))


def _joined(kinds) -> Column:
    return F.concat_ws(",", F.concat(*[F.transform(k, _named(k)) for k in kinds]))


def pii_report(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, the digest of the base spans, all spans as text, and their scores in that order."""
    found = find(docs)
    counts = [F.size(k).cast("long").alias(f"n_{k}") for k in BASE]
    return found.select("doc_id", *counts, F.sha2(_joined(BASE), 256).alias("base_sha256"), _joined([*BASE, *ADDED]).alias("spans"), F.concat_ws(",", F.concat(*[F.transform(k, lambda x: F.round(x["score"], 2).cast("string")) for k in [*BASE, *ADDED]])).alias("scores"))


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with every span replaced by its kind in angle brackets; overlapping spans are replaced as one.

    ``n_chars``, where there is one, is set to the new length. Null texts stay null.
    """
    extra = [c for c in docs.columns if c != "text"]
    found = find(docs, tuple(docs.columns))
    spans = F.array_sort(F.concat(*[F.transform(k, _ranged(k)) for k in [*BASE, *ADDED]]))
    found = found.withColumn("__spans", spans)
    # Fold from the left: text written so far and the position up to which the input is used.
    state = F.aggregate(
        "__spans", F.struct(F.array().cast("array<string>").alias("out"), F.lit(0).alias("at")),
        lambda acc, x: F.struct(
            F.when(x["s"] >= acc["at"], F.concat(acc["out"], F.array(F.substring(F.col("__t"), acc["at"] + 1, x["s"] - acc["at"]), F.concat(F.lit("<"), F.upper(x["k"]), F.lit(">"))))).otherwise(acc["out"]).alias("out"),
            F.greatest(acc["at"], x["e"]).alias("at")),
        lambda acc: F.concat(F.concat_ws("", acc["out"]), F.substring(F.col("__t"), acc["at"] + 1, F.length("__t"))))
    text = F.when(F.size("__spans") > 0, state).otherwise(F.col("text"))
    out = found.select(*extra, text.alias("text"))
    if "n_chars" in extra:
        out = out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(dict(docs.dtypes)["n_chars"])))
    return out.select(*docs.columns)
