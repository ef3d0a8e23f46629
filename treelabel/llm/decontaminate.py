"""Benchmark decontamination by templates.

Numbers, units after numbers and names (capitalised words inside a sentence) become typed placeholders; all else
becomes lower-case words. Windows of the resulting template are hashed and joined with the windows of the
benchmark items, so a question is found even if its numbers and names were exchanged. On each diagonal
(document position less item position) the slots of the matching windows are then compared with the item's, place by
place. Names and numbers of `FIRM` digits or more that an item repeats are one thing, so each must stand for one value:
the one at more than half of its places. A window with another value at a place (any, where none has more than half)
doesn't count. Short numbers and units often repeat by chance, so each of their places may have its own value. A window whose slots all
equal the item's counts always. A document is contaminated by an item if the windows that count are at least `coverage` of the item's.

In an item of fewer than 3 * `size` - 1 tokens one changed word can break half of the windows, so it is looked for by windows of `short` tokens as
well: these contaminate if, on diagonals close to each other, they cover at least `short_coverage` of the tokens that such windows could.

Only DataFrame functions are used. Document windows are never shuffled while the benchmark's windows, which are
counted first, are within `most_broadcast`; beyond it Spark joins them by shuffle. The same holds for the few documents
whose slots are compared. A window needs at least
`literal` words that are no placeholders (a short one `short_literal`). Items without such a window (shorter than one, or nearly all
numbers) have one window instead, all of their words and numbers as they stand: a document that holds these in a row is contaminated. Where an item
has fewer than `LONE` of them, which any text may hold by chance, it must be the whole document.

Null and empty texts match nothing, and neither do items without a word or number. Rows that repeat an id are judged each by its own text. Benchmark
rows that are null or repeated are safe (repeats are reported under each id). Texts of any length are taken whole; other columns, whatever their names, are
not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import let, written

WINDOW, LITERAL, COVERAGE = 8, 4, 0.5
SHORT, SHORT_LITERAL, SHORT_COVERAGE = 4, 3, 0.7
FIRM, CLOSE = 3, 8
LONE = 3

# Placeholders, from the private-use area so that no text holds them.
NUMBER, UNIT, NAME = "", "", ""
# Units that count as such right after a number.
UNITS = "kg|g|mg|t|km|m|cm|mm|mi|miles?|ft|feet|in|inch|inches|yd|yards?|l|ml|gal|gallons?|lb|lbs|oz|s|sec|seconds?|min|minutes?|h|hrs?|hours?|days?|weeks?|months?|years?|kmh|mph|usd|eur|dollars?|euros?|cents?|percent|degrees?|kb|mb|gb|tb|hz|khz|mhz|w|kw|v"

_NUMBER = r"\p{N}+(?:[.,]\p{N}+)*"
_NAME = rf"\p{{Lu}}(?<=[\p{{Ll}}\p{{N}},;:{NUMBER}{UNIT}{NAME}]\x20\p{{Lu}})\p{{Ll}}++(?![\p{{L}}\p{{N}}])"
_UNIT = rf"(?<={NUMBER}[\x20-]?)(?:{UNITS})(?![\p{{L}}\p{{N}}])"


def _clean(text: Column) -> Column:
    """The text, never null, without the placeholders' own characters."""
    text = F.coalesce(text, F.lit(""))
    marked = F.contains(text, F.lit(NUMBER)) | F.contains(text, F.lit(UNIT)) | F.contains(text, F.lit(NAME))
    return F.when(marked, F.translate(text, NUMBER + UNIT + NAME, "")).otherwise(text)


def template(text: Column) -> Column:
    """Template tokens of a text."""
    t = F.regexp_replace(_clean(text), _NUMBER, NUMBER)
    t = F.when(F.contains(t, F.lit(NUMBER)), F.regexp_replace(t, _UNIT, UNIT)).otherwise(t)
    t = F.lower(F.regexp_replace(t, _NAME, NAME))
    return F.regexp_extract_all(t, F.lit(rf"[{NUMBER}{UNIT}{NAME}]|\p{{L}}+"), F.lit(0))


def surface(text: Column) -> Column:
    """The words and numbers behind the template tokens, one for one, in lower case."""
    return F.regexp_extract_all(F.lower(_clean(text)), F.lit(rf"{_NUMBER}|\p{{L}}+"), F.lit(0))


def _windows(tokens: Column, sizes: list[int]) -> Column:
    """Hashes of the windows of all sizes at the first token, then at the second and so on. Those that reach past the end equal none that don't."""
    none = F.array().cast("array<bigint>")

    def slide(hashed: Column) -> Column:
        at = lambda i: F.array(*[F.xxhash64(F.lit(n), *[F.get(hashed, i + k) for k in range(n)]) for n in sizes])
        return F.when(F.size(hashed) >= min(sizes), F.flatten(F.transform(F.sequence(F.lit(0), F.size(hashed) - min(sizes)), at))).otherwise(none)

    return let(F.transform(tokens, lambda x: F.xxhash64(x)), slide)


def _place(j: str, sizes: list[int]) -> Column:
    """The token at which the j-th of _windows begins."""
    return F.floor(F.col(j) / len(sizes)).cast("int")


def benchmark_windows(items: DataFrame, size: int = WINDOW, literal: int = LITERAL, short: int = SHORT, short_literal: int = SHORT_LITERAL) -> DataFrame:
    """item_id, size, position and hash of the windows that take part; how many of that size the item has, and how many tokens they cover."""
    sizes = [size, short]
    rows = items.select("item_id", template(F.col("text")).alias("t")).dropDuplicates().where(F.size("t") >= size)
    rows = rows.select("item_id", "t", F.posexplode(_windows(F.col("t"), sizes)).alias("j", "window"))
    rows = rows.select("item_id", "t", "window", _place("j", sizes).alias("ipos"), F.when(F.col("j") % 2 == 0, size).otherwise(short).alias("size"))
    words = F.size(F.filter(F.slice("t", F.col("ipos") + 1, F.col("size")), lambda x: ~x.isin(NUMBER, UNIT, NAME)))
    whole = F.col("ipos") + F.col("size") <= F.size("t")
    rows = rows.where(whole & F.when(F.col("size") == size, words >= literal).otherwise((words >= short_literal) & (F.size("t") < 3 * size - 1)))
    rows = rows.select("item_id", "size", "ipos", "window")
    return rows.join(rows.groupBy("item_id", "size").agg(F.countDistinct("ipos").alias("n_windows"), _covered().alias("n_tokens")), ["item_id", "size"])


def whole_matches(docs: DataFrame, items: DataFrame, marks: DataFrame, anchor: int = WINDOW) -> DataFrame:
    """Documents (doc_id, row) that hold an item without windows (see benchmark_windows) word for word, once for each item.

    The item's first words, `anchor` at most, are looked up by hash; where they are found, all of its words are compared.
    """
    lone = items.select("item_id", surface(F.col("text")).alias("wanted")).where(F.size("wanted") > 0).dropDuplicates()
    lone = written(lone.join(marks.select("item_id").distinct(), "item_id", "left_anti"), "lone")
    rows = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("row"), surface(F.col("text")).alias("said"))
    lengths = sorted(r.n for r in lone.select(F.least(F.size("wanted"), F.lit(anchor)).alias("n")).distinct().collect())  # `anchor` of them at most
    sizes = [n for n in lengths if n >= LONE]
    tiny = lone.where(F.size("wanted") < LONE)
    found = rows.join(tiny, F.col("said") == F.col("wanted")) if lengths and lengths[0] < LONE else rows.join(lone.limit(0), F.lit(False))
    found = found.select("doc_id", "row", "item_id")
    if sizes:
        first = F.slice("wanted", 1, F.least(F.size("wanted"), F.lit(anchor)))
        keyed = lone.where(F.size("wanted") >= LONE).withColumn("window", F.xxhash64(F.size(first), first))
        cut = lambda i: F.array(*[F.xxhash64(F.lit(n), F.slice("said", i, n)) for n in sizes])
        hashed = F.flatten(F.transform(F.sequence(F.lit(1), F.size("said")), cut))
        windows = rows.where(F.size("said") >= sizes[0]).select("doc_id", "row", F.explode(F.array_distinct(hashed)).alias("window"))
        near = windows.join(keyed, "window").select(F.col("doc_id").alias("d"), F.col("row").alias("r"), "item_id", "wanted")
        texts = rows.dropDuplicates(["doc_id", "row"])
        both = texts.join(near, texts["doc_id"].eqNullSafe(near["d"]) & (texts["row"] == near["r"]))
        holds = F.exists(F.sequence(F.lit(1), F.size("said")), lambda i: F.slice("said", i, F.size("wanted")) == F.col("wanted"))
        found = found.unionByName(both.where(holds).select("doc_id", "row", "item_id"))
    return found.distinct()


def _covered() -> Column:
    """How many of an item's tokens the windows of a group cover."""
    return F.size(F.array_distinct(F.flatten(F.collect_set(F.sequence(F.col("ipos"), F.col("ipos") + F.col("size") - 1)))))


def contaminated(docs: DataFrame, items: DataFrame, size: int = WINDOW, literal: int = LITERAL, coverage: float = COVERAGE, most_broadcast: int = 1_000_000, short: int = SHORT, short_literal: int = SHORT_LITERAL, short_coverage: float = SHORT_COVERAGE) -> DataFrame:
    """A row for each document and item that contaminates it: doc_id, item_id, n_matched, n_windows and changed
    (whether some slot has another value than the item's). The two numbers are of windows of `size` if these suffice, else of `short` ones."""
    marks = written(benchmark_windows(items, size, literal, short, short_literal), "marks")
    alone = whole_matches(docs, items, marks, size)
    counts = {r["size"]: r["count"] for r in marks.groupBy("size").count().collect()}
    sizes = sorted(counts) or [size]
    if sum(counts.values()) <= most_broadcast:
        marks = F.broadcast(marks)
    row = F.xxhash64(F.coalesce("text", F.lit("")))
    windows = docs.select("doc_id", row.alias("row"), F.posexplode(_windows(template(F.col("text")), sizes)).alias("j", "window"))
    hits = windows.join(marks, "window").groupBy(
        "doc_id",
        "row",
        "item_id",
        "size",
        "n_windows",
        "n_tokens",
        (_place("j", sizes) - F.col("ipos")).alias("diagonal"),
    ).agg(F.collect_set("ipos").alias("at"))
    hits = written(hits, "hits")  # the one pass over all windows

    # Slots are compared where enough windows match at all, on all diagonals together.
    whole = F.col("size") == size
    matched = F.sum(F.size("at")).over(Window.partitionBy("doc_id", "row", "item_id", "size"))
    hits = hits.withColumn("n", matched).where(
        F.when(whole, F.col("n") >= coverage * F.col("n_windows")).otherwise(F.col("n") * short >= short_coverage * F.col("n_tokens")),
    ).drop("n")
    hits = written(hits, "enough")
    touched = hits.select(F.col("doc_id").alias("d"), F.col("row").alias("r")).distinct()
    if touched.count() <= most_broadcast:
        touched = F.broadcast(touched)
    texts = docs.join(
        touched,
        docs["doc_id"].eqNullSafe(touched["d"]) & (row == touched["r"]),
        "left_semi",
    ).select(F.col("doc_id").alias("d"), row.alias("r"), surface(F.col("text")).alias("said")).dropDuplicates(["d", "r"])
    asked = items.select(
        F.col("item_id").alias("i"),
        template(F.col("text")).alias("t"),
        surface(F.col("text")).alias("wanted"),
    ).dropDuplicates(["i", "t", "wanted"])
    joined = hits.join(texts, hits["doc_id"].eqNullSafe(texts["d"]) & (hits["row"] == texts["r"])).join(asked, hits["item_id"] == asked["i"])

    within = lambda p, place: (place >= p) & (place < p + F.col("size"))
    places = F.array_distinct(F.flatten(F.transform("at", lambda p: F.sequence(p, p + F.col("size") - 1))))
    slots = F.filter(places, lambda p: F.get("t", p).isin(NUMBER, UNIT, NAME))
    digits = lambda p: F.length(F.regexp_replace(F.get("wanted", p), r"\P{N}", ""))
    firm = lambda p: (F.get("t", p) == NAME) | ((F.get("t", p) == NUMBER) & (digits(p) >= FIRM))
    pairs = F.transform(
        slots,
        lambda p: F.struct(p.alias("p"), F.get("wanted", p).alias("item"), F.get("said", p + F.col("diagonal")).alias("doc"), firm(p).alias("firm")),
    )
    group = ["doc_id", "row", "item_id", "size", "n_windows", "n_tokens"]
    joined = joined.select(*group, "diagonal", "at", pairs.alias("pairs"))
    same = lambda x: F.filter("pairs", lambda y: y["item"] == x["item"])
    minor = F.filter("pairs", lambda x: x["firm"] & (2 * F.size(F.filter(same(x), lambda y: y["doc"].eqNullSafe(x["doc"]))) <= F.size(same(x))))
    other = F.filter("pairs", lambda x: ~x["item"].eqNullSafe(x["doc"]))
    joined = joined.withColumn("minor", F.transform(minor, lambda x: x["p"])).withColumn("other", F.transform(other, lambda x: x["p"]))
    counting = F.filter("at", lambda p: ~F.exists("minor", lambda m: within(p, m)) | ~F.exists("other", lambda o: within(p, o)))
    judged = joined.select(*group, "diagonal", "other", F.explode(counting).alias("ipos"))
    judged = judged.select(*group, "diagonal", "ipos", F.exists("other", lambda o: within(F.col("ipos"), o)).alias("changed"))

    sums = [F.countDistinct("ipos").alias("n_matched"), F.max("changed").alias("changed")]
    long = judged.where(whole).groupBy(*group).agg(*sums).where(F.col("n_matched") >= coverage * F.col("n_windows"))
    # Two rows of overlapping bands of diagonals, so that a word more or less doesn't part what belongs together.
    bands = F.array(F.struct(F.lit(0), F.floor(F.col("diagonal") / CLOSE)), F.struct(F.lit(1), F.floor((F.col("diagonal") + CLOSE // 2) / CLOSE)))
    near = judged.where(~whole).withColumn("band", F.explode(bands)).groupBy(*group, "band").agg(*sums, _covered().alias("covered"))
    near = near.where(F.col("covered") >= short_coverage * F.col("n_tokens")).drop("band", "covered")
    best = F.max(F.struct("size", "n_matched", "n_windows", "changed")).alias("best")
    judged = long.unionByName(near).groupBy("doc_id", "row", "item_id").agg(best).select(
        "doc_id",
        "item_id",
        "best.n_matched",
        "best.n_windows",
        "best.changed",
        "row",
    )
    one = F.lit(1).cast("bigint")
    return judged.unionByName(alone.select("doc_id", "item_id", one.alias("n_matched"), one.alias("n_windows"), F.lit(False).alias("changed"), "row"))
