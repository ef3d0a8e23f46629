"""Insertion, deletion and moves. No old label ever changes.

At an end, the outermost sibling's last ordinal moves by two. Between two siblings an even ordinal (a caret) makes room:
components after it are odd again, so a new node stays at its siblings' level. Where a code has no ordinal left, a caret at its edge
opens a chain, so that neither ends nor gaps ever close.

The rules stand here twice: for one gap in Python (`gap`), and for many rows as built-in expressions (`nth_in_gap`), which tests compare.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.codes import WIDE_STEP, CodeTable
from ..functions.label import ancestors, let, level, parent
from .numbering import Numbering

CHAIN = 6  # steps that the expressions take at one gap; each caret chain holds all of a code's ordinals
FEW = 200_000  # moves that may be sent to every task


def _edges(code: CodeTable) -> tuple[int, int]:
    """The least and the largest odd ordinal whose subtree bound can be written."""
    return code.low + 2 if code.low % 2 else code.low + 1, code.high - 2 if code.high % 2 else code.high - 1


def beside(suffix: list[int], step: int, k: int, code: CodeTable) -> list[list[int]]:
    """k suffixes beyond an outermost sibling's suffix, upwards (step 2) or downwards (-2), nearest first.

    An ordinal that has no room left in the code opens a caret chain at the table's end, so that ends never close.
    """
    out, now = [], list(suffix)
    bottom, top = _edges(code)
    for _ in range(k):
        first = now[0]
        if first % 2 == 0:  # beyond a careted sibling: the next odd ordinal itself, if the table has it
            free = first + (1 if step > 0 else -1)
            if bottom <= free <= top:
                now = [free]
            else:
                now = [first, *beside(now[1:], step, 1, code)[0]]
        elif bottom <= first + step <= top:
            now = [first + step]
        else:
            now = [first + (1 if step > 0 else -1), 1]
        out.append(now)
    return out


def between(left: list[int], right: list[int], k: int = 1, reuse_gaps: bool = False, code: CodeTable = WIDE_STEP) -> list[list[int]]:
    """k suffixes strictly between two siblings' suffixes (what follows their parent's label), ascending.

    At the first place where they differ: an even value strictly between serves as caret; else, if the right one is even,
    the new ones go below its next ordinal, and if the left one is even, above its next.
    With reuse_gaps a free odd value is used alone, though a deleted node may have had it.
    """
    i = next(n for n, (x, y) in enumerate(zip(left, right, strict=False)) if x != y)
    shared, x, y = left[:i], left[i], right[i]
    if reuse_gaps and k == 1:
        odd = x + 2 if x % 2 else x + 1
        if odd < y:
            return [[*shared, odd]]
    even = x + 1 if x % 2 else x + 2
    if even < y:
        return [[*shared, even, *rest] for rest in [[1], *beside([1], 2, k - 1, code)]]
    if y % 2 == 0 and x % 2:
        return [[*shared, y, *rest] for rest in reversed(beside(right[i + 1 :], -2, k, code))]
    return [[*shared, x, *rest] for rest in beside(left[i + 1 :], 2, k, code)]


def gap(parent_ords: list[int], left: list[int] | None, right: list[int] | None, k: int = 1, code: CodeTable = WIDE_STEP, reuse_gaps: bool = False) -> list[list[int]]:
    """k new children's ordinals in the gap between two siblings; a missing sibling is an end."""
    n = len(parent_ords)
    if left is None and right is None:
        suffixes = [[2 * i + 1] for i in range(k)]
    elif right is None:
        suffixes = beside(left[n:], 2, k, code)
    elif left is None:
        suffixes = beside(right[n:], -2, k, code)[::-1]
    else:
        suffixes = between(left[n:], right[n:], k, reuse_gaps, code)
    return [[*parent_ords, *s] for s in suffixes]


def _beyond(at: Column, sign: Column, code: CodeTable) -> Column:
    """The i-th label (from 0, nearest first) beyond an outermost sibling, upwards or downwards by `sign`.

    at: done (false), shared (what the label begins with), suffix (the sibling's ordinals after that) and i. Each step takes a free ordinal beside
    the suffix's first one if the code has that many, or else goes below its caret or opens a chain at the code's edge.
    """
    bottom, top = _edges(code)

    def step(s: Column, _: Column) -> Column:
        first = F.get(s["suffix"], F.lit(0))
        start = first + F.when(first % 2 == 0, sign).otherwise(2 * sign)
        return F.when(s["done"], s).otherwise(let(F.struct(first.alias("first"), start.alias("start")), lambda x: roomy(s, x)))

    def roomy(s: Column, x: Column) -> Column:
        left = F.floor(F.when(sign > 0, F.lit(top) - x["start"]).otherwise(x["start"] - F.lit(bottom)) / 2) + 1
        return let(F.when(x["start"].between(bottom, top), left).otherwise(0), lambda room: moved(s, x["first"], x["start"], room))

    def moved(s: Column, first: Column, start: Column, room: Column) -> Column:
        fits, below = s["i"] < room, (room == 0) & (first % 2 == 0)
        edge = F.when(room > 0, start + 2 * sign * (room - 1)).otherwise(first) + sign
        more = F.when(fits, start + 2 * sign * s["i"]).when(below, first).otherwise(edge)
        fresh = F.array(F.when(sign > 0, -1).otherwise(3).cast("bigint"))  # its first neighbour is 1
        suffix = F.when(below, F.slice(s["suffix"], 2, F.size(s["suffix"]))).otherwise(fresh)
        return F.struct(fits.alias("done"), F.concat(s["shared"], F.array(more)).alias("shared"), suffix.alias("suffix"), (s["i"] - room).alias("i"))

    full = F.raise_error(F.lit(f"no room left beside a node in {code.name}")).cast("array<bigint>")
    return F.aggregate(F.array(*[F.lit(n) for n in range(CHAIN)]), at, step, lambda s: F.when(s["done"], s["shared"]).otherwise(full))


def nth_in_gap(up: Column, left: Column, right: Column, i: Column, n: Column, code: CodeTable = WIDE_STEP, reuse_gaps: bool = False) -> Column:
    """Ordinals of the i-th (from 0) of n new children in the gap between two siblings; a null sibling is an end."""
    i, n = i.cast("bigint"), n.cast("bigint")
    whole = left.isNotNull() & right.isNotNull()
    # Where the two part: with one of them missing, right after the parent.
    parts = F.aggregate(
        F.sequence(F.lit(0), F.least(F.size(left), F.size(right)) - 1),
        F.lit(-1),
        lambda at, j: F.when((at < 0) & (F.get(left, j) != F.get(right, j)), j).otherwise(at),
    )
    parts = F.when(whole, parts).otherwise(F.size(up))

    def placed(at: Column) -> Column:
        x, y, shared = F.get(left, at), F.get(right, at), F.when(whole, F.slice(left, 1, at)).otherwise(up)
        even = F.when(x % 2 == 0, x + 2).otherwise(x + 1)
        caret = whole & (even < y)
        lower = F.when(whole, ~(even < y) & (y % 2 == 0) & (x % 2 != 0)).otherwise(left.isNull() & right.isNotNull())
        first = F.array(F.lit(-1).cast("bigint"))  # as if a sibling -1 stood there: 1, 3, 5 ... follow
        tail = lambda c: F.slice(c, at + F.when(whole, 2).otherwise(1), F.size(c))
        suffix = F.when(caret | (left.isNull() & right.isNull()), first).when(lower, tail(right)).otherwise(tail(left))
        more = F.when(~whole, F.array().cast("array<bigint>")).otherwise(F.array(F.when(caret, even).when(lower, y).otherwise(x)))
        state = F.struct(
            F.lit(False).alias("done"),
            F.concat(shared, more).alias("shared"),
            suffix.alias("suffix"),
            F.when(lower, n - 1 - i).otherwise(i).alias("i"),
        )
        found = _beyond(state, F.when(lower, -1).otherwise(1), code)
        if not reuse_gaps:
            return found
        odd = F.when(x % 2 == 0, x + 1).otherwise(x + 2)
        return F.when(whole & (n == 1) & (odd < y), F.concat(shared, F.array(odd))).otherwise(found)

    return let(parts, placed)


def gap_ordinals(up: Column, left: Column, right: Column, k: Column, code: CodeTable = WIDE_STEP, reuse_gaps: bool = False) -> Column:
    """gap() for each row, as an array of ordinal arrays."""
    return F.transform(F.sequence(F.lit(0), k.cast("int") - 1), lambda i: nth_in_gap(up, left, right, i, k, code, reuse_gaps))


def neighbours(nodes: DataFrame, parents: DataFrame) -> DataFrame:
    """parents (doc_id, ords) with the first and last of their children, null if they have none."""
    kids = nodes.where("level > 1 and node_type <> 2").select(F.col("doc_id").alias("k_doc"), parent(F.col("ords")).alias("k_up"), "ords")
    edges = kids.join(
        parents.select("doc_id", F.col("ords").alias("up")),
        (F.col("k_doc") == F.col("doc_id")) & (F.col("k_up") == F.col("up")),
        "left_semi",
    ).groupBy("k_doc", "k_up").agg(F.min("ords").alias("first"), F.max("ords").alias("last"))
    return parents.join(edges, (parents["doc_id"] == edges["k_doc"]) & (parents["ords"] == edges["k_up"]), "left").drop("k_doc", "k_up")


def insert_ends(nodes: DataFrame, parents: DataFrame, at: str = "last", k: int = 1, code: CodeTable = WIDE_STEP) -> DataFrame:
    """k new children of each parent at an end: doc_id, seq and ords of the new nodes, in order."""
    near = neighbours(nodes, parents)
    none = F.lit(None).cast("array<bigint>")
    left, right = (F.col("last"), none) if at == "last" else (none, F.col("first"))
    found = near.select("doc_id", F.posexplode(gap_ordinals(F.col("ords"), left, right, F.lit(k), code)).alias("seq", "new"))
    return found.select("doc_id", F.col("seq").cast("bigint").alias("seq"), F.col("new").alias("ords"))


def insert_between(gaps: DataFrame, k: int = 1, code: CodeTable = WIDE_STEP, reuse_gaps: bool = False) -> DataFrame:
    """k nodes in each gap (doc_id, up, left, right)."""
    found = gaps.select("doc_id", F.posexplode(gap_ordinals(F.col("up"), F.col("left"), F.col("right"), F.lit(k), code, reuse_gaps)).alias("seq", "new"))
    return found.select("doc_id", F.col("seq").cast("bigint").alias("seq"), F.col("new").alias("ords"))


def insert_subtree(roots: DataFrame, relative: list[list[int]]) -> DataFrame:
    """A subtree under each new root: the root itself and its descendants, given by their ordinals below it."""
    paths = F.array(F.array().cast("array<bigint>"), *[F.array(*[F.lit(o).cast("bigint") for o in r]) for r in relative])
    return roots.select("doc_id", F.explode(F.transform(paths, lambda r: F.concat("ords", r))).alias("ords"))


def delete_subtree(nodes: DataFrame, roots: DataFrame) -> DataFrame:
    """Nodes that are no root and below none of them; label and bound as stored."""
    from .joins import contain

    return contain(roots, nodes, "anti", "explore").join(roots.select("doc_id", "label"), ["doc_id", "label"], "left_anti").select(*nodes.columns)


def move_subtree(nodes: DataFrame, moves: DataFrame, most: int = FEW) -> DataFrame:
    """moves: doc_id, old (a root's ordinals), new (where it goes). Only moved rows get new ordinals; those of the others stay.

    A node below several moved roots goes with the deepest. There is one equality join for each length of a moved root's path, on the
    prefix of that length; up to `most` moves are sent to every task for it.
    """
    moves = moves.select(F.col("doc_id").alias("m_doc"), F.col("old").alias("m_old"), F.col("new").alias("m_new"))
    few = moves.limit(most + 1).count() <= most
    rows = nodes.withColumns({"tl_old": F.lit(None).cast("int"), "tl_new": F.lit(None).cast("array<bigint>")})
    for (length,) in sorted(moves.select(F.size("m_old")).distinct().collect(), reverse=True):
        keys = moves.where(F.size("m_old") == length)
        same = (rows["doc_id"] == F.col("m_doc")) & (F.slice(rows["ords"], 1, length) == F.col("m_old"))
        found = rows.join(F.broadcast(keys) if few else keys, same, "left")
        first = F.col("tl_new").isNull() & F.col("m_new").isNotNull()
        rows = found.withColumns({
            "tl_old": F.when(first, length).otherwise(F.col("tl_old")),
            "tl_new": F.when(first, F.col("m_new")).otherwise(F.col("tl_new")),
        }).drop("m_doc", "m_old", "m_new")
    ords = F.when(F.col("tl_new").isNull(), F.col("ords")).otherwise(F.concat("tl_new", F.slice("ords", F.col("tl_old") + 1, F.size("ords"))))
    moved = rows.withColumn("ords", ords)
    return (moved.withColumn("level", level(F.col("ords"))) if "level" in nodes.columns else moved).select(*nodes.columns)


def apply_edits(edits: DataFrame, code: CodeTable = WIDE_STEP, reuse_gaps: bool = False, order: tuple[str, ...] = ("edit_id",), keep: tuple[str, ...] = ("edit_id",)) -> DataFrame:
    """New nodes for a batch of insertions: the columns of `keep`, doc_id and ords.

    edits: doc_id, up, left, right (ordinals; null at an end) and the columns of `order` and `keep`. Edits of one gap are numbered in
    `order` and share one caret, so no two get the same label. Numbers come from buckets, so that a gap
    that gets any share of the batch is dealt to many tasks; each label is computed in its own row.
    """
    whole = lambda c: F.coalesce(F.col(c), F.array().cast("array<bigint>"))
    gap_key = ["doc_id", "tl_u", "tl_l", "tl_r"]
    keyed = edits.withColumns({"tl_u": F.col("up"), "tl_l": whole("left"), "tl_r": whole("right")})
    sizes = keyed.groupBy(*gap_key).agg(F.count("*").alias("tl_size")).select(*[F.col(c).alias(f"s_{c}") for c in gap_key], "tl_size")
    placed = Numbering(keyed, gap_key, list(order)).joined(sizes, [f"s_{c}" for c in gap_key])
    ords = nth_in_gap(F.col("up"), F.col("left"), F.col("right"), F.col("tl_place") - 1, F.col("tl_size"), code, reuse_gaps)
    return placed.select(*keep, "doc_id", ords.alias("ords"))
