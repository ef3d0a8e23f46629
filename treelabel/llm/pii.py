"""Personal data: base spans, and further spans chosen by boosted trees among overlapping candidates.

All of it is row-local DataFrame functions; no row leaves its partition and nothing runs in Python.

*Base spans* are leftmost non-overlapping matches of one pattern per kind; those that fail the kind's test are
dropped without a retry. The patterns below find the same matches as their plain forms, but with possessive
repeats and an anchor at the start of a run, so that a long run of digits or letters costs linear time.
Positions come from the lengths of the pieces between matches, in code points.

*Candidates* come from looser patterns (written-out addresses, numbers without a country code, card-like groups,
IPv6) and may overlap. Each gets features of its format and of the characters around it. Boosted trees,
fitted on examples made from templates and calibrated on held-out ones, give a probability; a
threshold for each kind is the lowest at which the held-out examples reach the wanted precision. A candidate over
its threshold becomes a span unless it overlaps a base span or a candidate with a higher probability.

Null and empty texts have no spans. Ids may be null or repeated; other columns are passed over.
"""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .boosting import Trees, fit_trees
from .common import let

KINDS = ("email", "ip", "card", "phone")

_LOCAL = "[A-Za-z0-9._%+-]"
BASE = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: What a text must hold for its kind's pattern to match.
_HINT = {"email": "@", "ip": ".", "phone": "+"}

CANDIDATES = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+\x20?(?:\[at\]|\(at\)|\{at\}|\x20at\x20|@)\x20?[A-Za-z0-9-]{1,63}+(?:\x20?(?:\[dot\]|\(dot\)|\{dot\}|\x20dot\x20|\.)\x20?[A-Za-z0-9-]{2,63}+){1,4}",
    "ip": r"(?<![0-9A-Za-z:.])(?:(?:[0-9A-Fa-f]{1,4}:){3,7}:?[0-9A-Fa-f]{1,4}|[0-9]{1,3}(?:\x20?(?:\[\.\]|\(\.\)|\[dot\])\x20?[0-9]{1,3}){3})(?![0-9A-Za-z:])",
    "card": r"(?<![0-9A-Za-z.-])[0-9]{4}(?:[\x20./_-][0-9]{4,6}){2,3}(?![0-9A-Za-z])",
    "phone": r"(?<![0-9A-Za-z+.-])(?:00[\x20-]?[0-9]{1,3}[\x20.-])?(?:\([0-9]{2,4}\)|[0-9]{2,4})[\x20.-][0-9]{3,4}[\x20.-]?[0-9]{3,4}(?![0-9A-Za-z])",
}
_CAN_HINT = {"email": r"@|\bat\b", "ip": r":|\[\.\]|\(\.\)|\[dot\]", "card": r"[0-9]{4}", "phone": r"[0-9]{3}"}

# Words that tell what a number nearby is.
FOR = {
    "email": r"(?i)\b(?:e-?mail|mail|contact|write|reach|address|correo|courriel)\b",
    "ip": r"(?i)\b(?:ip|address|host|server|ping|addr|gateway|login)\b",
    "card": r"(?i)\b(?:card|visa|mastercard|amex|credit|debit|karte|carte|tarjeta|pay|payment)\b",
    "phone": r"(?i)\b(?:call|phone|tel|mobile|cell|fax|telefon|whatsapp|contact|reach|ring|dial)\b",
}
AGAINST = r"(?i)\b(?:order|invoice|version|isbn|issn|serial|part|ticket|ref|item|model|token|id|sku|range|pages?|score|date|no)\b"
AROUND = 28
FEATURES = ["digits", "length", "signs", "letters", "brackets", "variety", "luhn", "for", "against", "clean", "groups", *KINDS]


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    """Whether decimal digits pass the checksum."""

    def passes(d: Column) -> Column:
        def add(total: Column, i: Column) -> Column:
            one = F.ascii(F.substr(d, F.length(d) - i, F.lit(1))) - 48
            return total + F.when(i % 2 == 0, one).otherwise(F.when(one > 4, one * 2 - 9).otherwise(one * 2))

        return F.aggregate(F.sequence(F.lit(0), F.length(d) - 1), F.lit(0), add) % 10 == 0

    return let(digits, passes)


def _passes(kind: str, match: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(match, r"\."), lambda x: F.coalesce(F.regexp_replace(x, "^0+(?=.)", "").try_cast("int"), F.lit(999)) <= 255)
    n = F.length(_digits(match))
    if kind == "card":
        return F.when(n.between(13, 19), _luhn(_digits(match))).otherwise(False)
    return n.between(9, 15) if kind == "phone" else F.lit(True)


_SPANS = "array<struct<kind:string,start:int,end:int,match:string>>"


def _matches(text: Column, pattern: str, kind: str) -> Column:
    """All matches as structs (kind, start, end, match), in order."""
    empty = F.array().cast(_SPANS)

    def walk(found: Column, pieces: Column) -> Column:
        def add(state: Column, i: Column) -> Column:
            match = F.element_at(found, i)
            start = state["at"] + F.length(F.element_at(pieces, i))
            end = start + F.length(match)
            row = F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end"), match.alias("match"))
            return F.struct(end.alias("at"), F.concat(state["rows"], F.array(row)).alias("rows"))

        return F.aggregate(F.sequence(F.lit(1), F.size(found)), F.struct(F.lit(0).alias("at"), empty.alias("rows")), add, lambda s: s["rows"])

    def placed(found: Column) -> Column:
        return F.when(F.size(found) > 0, let(F.split(text, pattern, -1), lambda pieces: walk(found, pieces))).otherwise(empty)

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), placed)


def base_spans(text: Column, kind: str) -> Column:
    spans = F.filter(_matches(text, BASE[kind], kind), lambda x: _passes(kind, x["match"]))
    empty = F.array().cast(_SPANS)
    hint = F.contains(text, F.lit(_HINT[kind])) if kind in _HINT else F.regexp_like(text, F.lit("[0-9][0-9 -]{11}"))
    return F.when(hint, spans).otherwise(empty)


def _featured(text: Column, candidate: Column) -> Column:
    """The candidate with its features, all doubles."""
    match, kind = candidate["match"], candidate["kind"]
    before = F.substr(text, F.greatest(candidate["start"] - AROUND + 1, F.lit(1)), F.least(candidate["start"], F.lit(AROUND)))
    after = F.substr(text, candidate["end"] + 1, F.lit(AROUND))
    both = F.concat(before, F.lit(" # "), after)
    digits = _digits(match)
    hit = lambda c: c.cast("double")
    said = F.lit(False)
    for k in KINDS:
        said = F.when(kind == k, F.regexp_like(both, F.lit(FOR[k]))).otherwise(said)
    size = F.length(digits)
    values = {
        "digits": hit(size), "length": hit(F.length(match)), "signs": hit(F.length(F.regexp_replace(match, r"[0-9A-Za-z\x20]", ""))),
        "letters": hit(F.length(F.regexp_replace(match, "[^A-Za-z]", ""))), "brackets": hit(F.length(F.regexp_replace(match, r"[^\[\](){}]", ""))),
        "variety": hit(F.size(F.array_distinct(F.split(digits, "")))), "luhn": hit(F.when(size.between(13, 19), _luhn(digits)).otherwise(False)),
        "for": hit(said), "against": hit(F.regexp_like(before, F.lit(AGAINST))), "clean": hit(F.regexp_like(before, F.lit(r"(?:^|\s|[:(,])$")) & F.regexp_like(after, F.lit(r"^(?:$|[\s.,;:)!?])"))),
        "groups": hit(F.size(F.split(F.trim(F.regexp_replace(match, "[^0-9A-Fa-f]+", " ")), " "))),
    } | {k: hit(kind == k) for k in KINDS}
    return F.struct(
        candidate["kind"].alias("kind"),
        candidate["start"].alias("start"),
        candidate["end"].alias("end"),
        *[F.coalesce(v, F.lit(0.0)).alias(f"f_{n}") for n, v in values.items()],
    )


def candidates(text: Column) -> Column:
    """Candidates of all kinds with their features."""
    empty = F.array().cast(_SPANS)
    each = [F.when(F.regexp_like(text, F.lit(_CAN_HINT[k])), _matches(text, CANDIDATES[k], k)).otherwise(empty) for k in KINDS]
    return let(F.concat(*each), lambda all: F.transform(all, lambda x: _featured(text, x)))


def examples(seed: int = 5, rounds: int = 220) -> list[tuple[str, str, int]]:
    """Texts that hold one example each: (text, kind, whether it is personal)."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice(["an", "or", "el", "ti", "mo", "ra", "lu", "sen", "der", "que"]) for _ in range(r.randint(1, 3)))
    digits = lambda n: "".join(r.choice("0123456789") for _ in range(n))
    some = lambda n: " ".join(word() for _ in range(n))

    def luhn(n: int) -> str:
        s = digits(n - 1)
        total = sum(sum(divmod(int(d) * 2, 10)) if i % 2 == 0 else int(d) for i, d in enumerate(reversed(s)))
        return s + str(-total % 10)

    def four(s: str, sep: str) -> str:
        return sep.join(s[i : i + 4] for i in range(0, 16, 4))

    out = []
    for _ in range(rounds):
        at, dot = r.choice([("[at]", "[dot]"), ("(at)", "(dot)"), (" [at] ", " [dot] "), (" at ", " dot ")])
        area, a, b = digits(3), digits(3), digits(4)
        rows = [
            ("email", 1, f"{word()}.{word()}{at}{word()}{dot}{r.choice(['com', 'org', 'net'])}", ["write to", "my email is", "contact", some(1)]),
            ("email", 0, f"{word()} at {word()}.{word()}", [some(1), "look", "he was"]),
            ("ip", 1, ":".join(f"{r.randrange(65536):x}" for _ in range(8)), ["server", "the host", "ip", some(1)]),
            ("ip", 1, "[.]".join(str(r.randrange(256)) for _ in range(4)), ["ip", "gateway", some(1)]),
            ("ip", 0, ":".join(f"{r.randrange(60):02d}" for _ in range(4)), ["date", "score", some(1)]),
            ("card", 1, four(luhn(16), r.choice("./_")), ["my card", "visa", "credit card", "pay with"]),
            ("card", 0, four(digits(16), r.choice(" ./_-")), ["order", "serial", "ref", some(1)]),
            (
                "phone",
                1,
                r.choice([f"({area}) {a}-{b}", f"{area}-{a}-{b}", f"{area}.{a}.{b}", f"00{digits(2)} {area} {a} {b}"]),
                ["call", "phone", "tel", "mobile:", "dial"],
            ),
            ("phone", 0, r.choice([f"{area}-{a}-{b}", f"{area} {a} {b}", f"{area}.{a}.{b}"]), ["order", "part no", "ticket", "ref", "range", some(1)]),
        ]
        out += [(
            f"{some(r.randint(2, 6))} {r.choice(lead)} {value}{r.choice(['', '.', ','])} {some(r.randint(2, 5))}",
            kind,
            label,
        ) for kind, label, value, lead in rows]
    return out


class Chooser:
    """Fitted trees and a threshold for each kind."""

    def __init__(self, trees: Trees, thresholds: dict[str, float]):
        self.trees, self.thresholds = trees, thresholds

    def chosen(self, text: Column, base: Column) -> Column:
        """Candidates over their thresholds that overlap neither base spans nor likelier candidates."""
        overlaps = lambda x, y: (x["start"] < y["end"]) & (y["start"] < x["end"])
        scored = F.transform(
            candidates(text),
            lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end"), self.trees.expression(lambda n: x[f"f_{n}"]).alias("p")),
        )

        def over(x: Column) -> Column:
            bar = F.lit(2.0)
            for k, t in self.thresholds.items():
                bar = F.when(x["kind"] == k, F.lit(float(t))).otherwise(bar)
            return (x["p"] >= bar) & ~F.exists(base, lambda y: overlaps(x, y))

        better = lambda x, y: (y["p"] > x["p"]) | ((y["p"] == x["p"]) & ((y["start"] < x["start"]) | ((y["start"] == x["start"]) & (y["kind"] < x["kind"]))))
        return let(F.filter(scored, over), lambda likely: F.filter(likely, lambda x: ~F.exists(likely, lambda y: overlaps(x, y) & better(x, y))))


_FITTED: dict[tuple, Chooser] = {}


def fit_chooser(spark: SparkSession, precision: float = 0.97, seed: int = 5) -> Chooser:
    """Trees from made examples, whose candidates and features Spark finds as it does for documents."""
    if (precision, seed) in _FITTED:
        return _FITTED[precision, seed]
    made = spark.createDataFrame(examples(seed), "text string, kind string, label int")
    rows = made.select(
        "kind",
        "label",
        F.explode(candidates(F.col("text"))).alias("c"),
    ).where("c.kind = kind").select("kind", "label", *[f"c.f_{n}" for n in FEATURES]).collect()
    rows = sorted(map(tuple, rows), key=lambda x: hash(x[2:]))
    x, y, kinds = np.array([r[2:] for r in rows]), np.array([r[1] for r in rows]), np.array([r[0] for r in rows])
    trees = fit_trees(x, y, FEATURES)
    held = np.arange(len(y)) % 4 == 3  # neither the trees nor their calibration have seen these
    p, thresholds = trees.probability(x), {}
    for k in KINDS:
        own = held & (kinds == k)
        fine = [t for t in sorted(set(p[own])) if t >= 0.5 and y[own & (p >= t)].mean() >= precision]
        thresholds[k] = float(fine[0]) if fine else 2.0
    _FITTED[precision, seed] = Chooser(trees, thresholds)
    return _FITTED[precision, seed]


def find_personal(docs: DataFrame, precision: float = 0.97) -> DataFrame:
    """doc_id, counts and checksum of base spans, all spans as text, and the number of added ones."""
    chooser = fit_chooser(docs.sparkSession, precision)
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", text.alias("text")).select("*", *[base_spans(F.col("text"), k).alias(k) for k in KINDS])
    rows = rows.withColumn("base", F.concat(*KINDS))
    rows = rows.withColumn("added", chooser.chosen(F.col("text"), F.col("base")))
    said = lambda spans: F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"]))
    bare = lambda spans, k: F.transform(
        F.filter(spans, lambda x: x["kind"] == k),
        lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), x["kind"].alias("kind")),
    )
    everything = F.concat(*[F.sort_array(F.concat(bare(F.col(k), k), bare(F.col("added"), k))) for k in KINDS])
    return rows.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(F.array_join(said(F.col("base")), ","), 256).alias("base_sha256"),
        F.array_join(said(everything), ",").alias("spans"), F.size("added").cast("long").alias("n_added"),
    )
