"""Near-duplicate groups: b-bit MinHash signatures joined by a multi-index Hamming join.

A text's set holds its distinct shingles of five words. Its signature is K symbols of 16 bits, the low bits of
the minima of K hash functions. Two sets of similarity J differ in a symbol with probability 1 - J or so, so
the distance of a pair at the threshold is binomial; K and the distance bound are chosen so that fewer than one
in 100,000 such pairs lies beyond it.

*Join.* A signature is split into m chunks. Among pairs within distance 2m - 1 some chunk has one differing
symbol at most (pigeonhole), so each chunk is entered under all its variants that leave out one symbol,
and every such pair shares a key, whatever the two differing symbols are. No bucket is cut or skipped.

*Groups, not pairs.* Texts with equal sets are one class, known by its smallest id. What is wanted are connected
components, so a bucket first links its members to one pivot (the smallest, then others at random), and
each such link is confirmed on the full sets. Members already connected need no pair between them. Then all
pairs in a bucket that lie in different components and within the distance bound are confirmed, block by block,
so that nothing that the signatures can find is lost and a large group of copies costs a link for each
member rather than one for each pair. Between the two steps, shingles that only one text of the open buckets
has are counted: they bound the intersection, which rules out exactly what cannot be a link.

*Components* are kept with the members. Each round contracts its links to pairs of components, so that later rounds work on what is still apart.
Up to `LOCAL` such pairs, counted first, are one task's union-find; more go through rounds of grouping and joining.

A null text or one without words has an empty set and is linked with nothing; a shorter text's only shingle
is its whole word sequence. A null id takes no part. Rows that repeat an id share its group. Lower-casing
touches A-Z only; words end at space and the characters 9 to 13.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, written

WORDS, CHUNK, BLOCK = 5, 5, 2048
LOCAL = 1_000_000  # pairs of ids (16 bytes each) whose components one task finds
_MUL = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9))


def chunks_for(similarity: float, missed: float = 1e-5) -> int:
    """The fewest chunks with which at most `missed` of the pairs at that similarity exceed the distance bound."""
    for m in range(2, 200):
        k, p = CHUNK * m, 1 - similarity
        within = sum(math.comb(k, i) * p**i * (1 - p) ** (k - i) for i in range(2 * m))
        if 1 - within <= missed:
            return m
    raise ValueError(f"similarity {similarity} is too low for chunks of {CHUNK} symbols with one error")


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _MUL[0]
    x = (x ^ (x >> np.uint64(29))) * _MUL[1]
    return x ^ (x >> np.uint64(32))


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's shingles."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return np.empty(0, dtype=np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, parts), dtype=np.uint64, count=len(parts))
    n = max(1, len(h) - words + 1)
    out = np.zeros(n, dtype=np.uint64)
    for i in range(min(words, len(h))):
        out = _mix(out * _MUL[2] + h[i : i + n])
    if len(h) < words:
        out = _mix(out + np.uint64(len(h)))
    return np.unique(out)


def signature(found: np.ndarray, k: int) -> bytes:
    """k symbols of 16 bits."""
    seeds = _mix(np.arange(1, k + 1, dtype=np.uint64) * _MUL[1])
    low = np.full(k, np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(found), 4096):
        part = found[at : at + 4096]
        x = part[:, None] ^ seeds[None, :]
        x = (x ^ (x >> np.uint64(32))) * _MUL[0]
        low = np.minimum(low, (x ^ (x >> np.uint64(29))).min(axis=0))
    return (low * _MUL[1] >> np.uint64(48)).astype("<u2").tobytes()


def signed_sets(docs: DataFrame, k: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, digest of the set and signature of every document."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, digests, signs = [], [], []
            for text in batch.column(1):
                found = shingles(text.as_py())
                sizes.append(len(found))
                digests.append(hashlib.blake2b(found.tobytes(), digest_size=16).digest() if len(found) else None)
                signs.append(signature(found, k) if len(found) else None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(signs, pa.binary())],
                names=["doc_id", "n_shingles", "digest", "sign"],
            )

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col)).mapInArrow(sign, "doc_id long, n_shingles long, digest binary, sign binary")


def _key_matrix(signs: np.ndarray) -> np.ndarray:
    """Keys (n, m, CHUNK) of n signatures (n, m, CHUNK): the last index tells the symbol left out."""
    n, m, _ = signs.shape
    signs = signs.astype(np.uint64)
    out = np.empty((n, m, CHUNK), dtype=np.uint64)
    for gone in range(CHUNK):
        key = np.arange(m, dtype=np.uint64)[None, :] * np.uint64(CHUNK) + np.uint64(gone) + np.zeros((n, 1), dtype=np.uint64)
        for i in range(CHUNK):
            if i != gone:
                key = _mix(key * _MUL[2] + signs[:, :, i] + np.uint64(1))
        out[:, :, gone] = key
    return out


def _one_key(symbols: np.ndarray, chunk: np.ndarray, gone: np.ndarray) -> np.ndarray:
    """The keys of chunks (n, CHUNK) of the given numbers without the given symbols, as in _key_matrix."""
    key = (chunk * CHUNK + gone).astype(np.uint64)
    for i in range(CHUNK):
        key = np.where(gone == i, key, _mix(key * _MUL[2] + symbols[:, i].astype(np.uint64) + np.uint64(1)))
    return key


def _keys(classes: DataFrame, m: int) -> DataFrame:
    """(key, doc_id) for each chunk and each symbol of it that is left out."""

    def enter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in (whole.slice(at, 1000) for at in range(0, whole.num_rows, 1000)):
                signs = np.frombuffer(b"".join(batch.column(1).to_pylist()), dtype="<u2").reshape(batch.num_rows, m, CHUNK)
                names = np.repeat(np.array(batch.column(0)), m * CHUNK)
                yield pa.RecordBatch.from_arrays([pa.array(_key_matrix(signs).reshape(-1).view(np.int64)), pa.array(names)], names=["key", "doc_id"])

    return classes.select("doc_id", "sign").mapInArrow(enter, "key long, doc_id long")


def _members(classes: DataFrame, m: int) -> DataFrame:
    """(key, doc_id, pivot) of each key that several classes have; the pivot is the smallest of them. Keys are made and shuffled once."""
    spec = Window.partitionBy("key").orderBy("doc_id")
    rows = _keys(classes, m).withColumns({"pivot": F.first("doc_id").over(spec), "next": F.lead("doc_id").over(spec)})
    return rows.where((F.col("pivot") < F.col("doc_id")) | F.col("next").isNotNull()).drop("next")


def _alone(texts: DataFrame, docs: DataFrame) -> DataFrame:
    """(doc_id, n_alone) of the given documents: how many of their shingles no other of them has."""

    def explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                found = shingles(text.as_py())
                yield pa.RecordBatch.from_arrays([pa.array(found.view(np.int64)), pa.array(np.full(len(found), name, dtype=np.int64))], names=["shingle", "doc_id"])

    each = texts.join(docs, "doc_id", "left_semi").select("doc_id", "text").mapInArrow(explode, "shingle long, doc_id long")
    twice = texts.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id")  # ids of several texts: nothing is known of them
    single = each.groupBy("shingle").agg(F.min("doc_id").alias("doc_id"), F.max("doc_id").alias("last")).where("doc_id = last")
    return single.groupBy("doc_id").agg(F.count("*").alias("n_alone")).join(twice, "doc_id", "left_anti")


def _forest(pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids in pairs (n, 2), and the smallest id of each one's component: union-find over whole arrays."""
    names, at = np.unique(pairs, return_inverse=True)
    ends, root = at.reshape(-1, 2), np.arange(len(names))
    while len(ends):
        low = ends.min(axis=1)
        np.minimum.at(root, ends.max(axis=1), low)  # each points to a smaller one
        while (np.take(root, root) != root).any():
            root = np.take(root, root)
        ends = np.take(root, ends)
        ends = ends[ends[:, 0] != ends[:, 1]]
    return names, names[root]


def connected(edges: DataFrame, local: int = LOCAL) -> DataFrame:
    """(doc_id, component) of every id in edges (a, b): the smallest id of its component.

    Up to `local` distinct edges one task finds all. More are worked on by large-star and small-star steps, each a grouping and a
    join, until nothing moves.
    """
    edges = written(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a > b").distinct(), "edges")
    if edges.limit(local + 1).count() <= local:

        def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [np.column_stack([np.array(b.column(0)), np.array(b.column(1))]) for b in batches]
            names, roots = _forest(np.concatenate(held) if held else np.empty((0, 2), dtype=np.int64))
            for at in range(0, len(names), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(x[at : at + 100_000], pa.int64()) for x in (names, roots)], names=["doc_id", "component"])

        return edges.coalesce(1).mapInArrow(find, "doc_id long, component long")
    before = None
    while True:
        both = edges.union(edges.select("b", "a"))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").where("b > a and b > m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(
            F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"),
            F.col("m").alias("b"),
        ).where("a > b").distinct()
        edges, old = written(small, "stars"), edges
        discard(old)
        now = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == before:
            return edges.select(F.col("a").alias("doc_id"), F.col("b").alias("component")).union(edges.select(F.col("b"), F.col("b"))).distinct()
        before = now


def _symbols(column) -> np.ndarray:
    """Signatures as rows of symbols."""
    return np.frombuffer(b"".join(column.to_pylist()), dtype="<u2").reshape(len(column), -1)


def _reachable(n_a, n_b, alone_a, alone_b):
    """The largest intersection that two sets can have, given their sizes and shingles that no one shares."""
    return F.least(n_a - alone_a, n_b - alone_b)


class _Confirming:
    """Links candidate pairs (a, b) whose signatures are near and whose full sets are similar enough."""

    def __init__(self, classes: DataFrame, texts: DataFrame, m: int, percent: int):
        """classes: doc_id, sign, n_shingles and n_alone (0 if not known)."""
        self.classes, self.texts, self.bound, self.percent = classes, texts, 2 * m - 1, percent

    def near(self, pairs: DataFrame) -> DataFrame:
        """Pairs within the distance bound; those whose sizes exclude the threshold go first."""
        bound = self.bound

        def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    near = np.count_nonzero(_symbols(batch.column(2)) != _symbols(batch.column(3)), axis=1) <= bound
                    yield batch.select([0, 1]).filter(pa.array(near))

        side = lambda c: self.classes.select(
            F.col("doc_id").alias(c),
            F.col("sign").alias(f"sign_{c}"),
            F.col("n_shingles").alias(f"n_{c}"),
            F.col("n_alone").alias(f"alone_{c}"),
        )
        joined = pairs.join(side("a"), "a").join(side("b"), "b")
        most = _reachable(*(F.col(c) for c in ("n_a", "n_b", "alone_a", "alone_b")))
        joined = joined.where(100 * most >= self.percent * (F.col("n_a") + F.col("n_b") - most))
        return joined.select("a", "b", "sign_a", "sign_b").mapInArrow(check, "a long, b long")

    def similar(self, pairs: DataFrame) -> DataFrame:
        percent = self.percent

        def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sets = lru_cache(maxsize=64)(shingles)
            for batch in batches:
                keep = []
                for x, y in zip(batch.column(2), batch.column(3), strict=True):
                    p, q = sets(x.as_py()), sets(y.as_py())
                    both = len(np.intersect1d(p, q, assume_unique=True))
                    keep.append(100 * both >= percent * (len(p) + len(q) - both))
                yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

        side = lambda c: self.texts.select(F.col("doc_id").alias(c), F.col("text").alias(f"text_{c}"))
        return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "text_a", "text_b").mapInArrow(check, "a long, b long")

    def __call__(self, pairs: DataFrame) -> DataFrame:
        return self.similar(self.near(pairs.distinct()).distinct())


def _against_pivot(texts: DataFrame, docs: DataFrame, first: DataFrame) -> DataFrame:
    """(doc_id, pivot, held, extra): which shingles of its pivot a document has, as bits, and how many others it has."""

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = lru_cache(maxsize=64)(shingles)
        for batch in batches:
            held, extra = [], []
            for own, other in zip(batch.column(2), batch.column(3), strict=True):
                x, p = shingles(own.as_py()), sets(other.as_py())
                has = np.isin(p, x, assume_unique=True)
                held.append(np.packbits(has).tobytes())
                extra.append(len(x) - int(has.sum()))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(held, pa.binary()), pa.array(extra, pa.int64())],
                names=["doc_id", "pivot", "held", "extra"],
            )

    pivots = texts.select(F.col("doc_id").alias("pivot"), F.col("text").alias("other"))
    joined = first.join(docs, "doc_id", "left_semi").join(texts, "doc_id").join(pivots, "pivot").select("doc_id", "pivot", "text", "other")
    once = joined.mapInArrow(mark, "doc_id long, pivot long, held binary, extra long")
    # An id that several texts share has no one answer, and none is given.
    return once.groupBy("doc_id").agg(
        F.first("pivot").alias("pivot"),
        F.first("held").alias("held"),
        F.first("extra").alias("extra"),
        F.count("*").alias("n"),
    ).where("n = 1").drop("n")


def _index_pairs(starts: list[int], ends: list[int], left: np.ndarray, right: np.ndarray, most: int = 100_000) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row numbers of all pairs of a left and a right row of each stretch of rows, some `most` at a time; rows that are both are paired once."""
    held, size = [], 0
    for start, end in zip(starts, ends, strict=True):
        a, b = start + np.flatnonzero(left[start:end]), start + np.flatnonzero(right[start:end])
        alike = len(a) == len(b) and (a == b).all()
        step = max(1, most // max(1, len(b)))
        for at in range(0, len(a), step):
            x, y = np.repeat(a[at : at + step], len(b)), np.tile(b, len(a[at : at + step]))
            held.append((x[x < y], y[x < y]) if alike else (x, y))
            size += len(held[-1][0])
            if size >= most:
                yield tuple(map(np.concatenate, zip(*held, strict=True)))
                held, size = [], 0
    if held:
        yield tuple(map(np.concatenate, zip(*held, strict=True)))


class _Bucket:
    """Whole groups of members, all of whose pairs are looked at together."""

    def __init__(self, rows: pa.Table, bound: int, percent: int):
        self.bound, self.percent = bound, percent
        self.key, self.i, self.j, own, self.names, self.parts, self.n, self.alone, self.pivots, self.extra, self.known = (
            np.array(rows.column(c)) for c in ("key", "i", "j", "own", "doc_id", "component", "n_shingles", "n_alone", "pivot", "extra", "known")
        )
        self.flat = _symbols(rows.column("sign"))
        self.held = rows.column("held").to_pylist()
        self.left, self.right = own == self.i, own == self.j
        changes = np.flatnonzero((np.diff(self.key) != 0) | (np.diff(self.i) != 0) | (np.diff(self.j) != 0)) + 1
        self.starts, self.ends = [0, *changes.tolist()], [*changes.tolist(), len(self.key)]

    def _allowed(self, both, x, y):
        return 100 * both >= self.percent * (self.n[x] + self.n[y] - both)

    def _shares_pivot(self, x: int, y: int) -> bool:
        """Whether what both hold of a common pivot, and what else they have, lets them be similar."""
        if not (self.known[x] and self.known[y] and self.pivots[x] == self.pivots[y]):
            return True
        both = (int.from_bytes(self.held[x], "big") & int.from_bytes(self.held[y], "big")).bit_count()
        return self._allowed(both + min(self.extra[x], self.extra[y], max(0, self.extra[x] - self.alone[x]), max(0, self.extra[y] - self.alone[y])), x, y)

    def pairs(self) -> pa.RecordBatch:
        a, b = [], []
        for x, y in _index_pairs(self.starts, self.ends, self.left, self.right):
            most = np.minimum(self.n[x] - self.alone[x], self.n[y] - self.alone[y])
            fine = (self.parts[x] != self.parts[y]) & self._allowed(most, x, y)
            x, y = x[fine], y[fine]
            near = np.count_nonzero(self.flat[x] != self.flat[y], axis=1) <= self.bound
            x, y = x[near], y[near]
            if not len(x):
                continue
            signs = self.flat[x].reshape(len(x), -1, CHUNK)
            same = signs == self.flat[y].reshape(len(x), -1, CHUNK)
            shared, row = same.sum(axis=2), np.arange(len(x))
            first = (shared >= CHUNK - 1).argmax(axis=1)  # the first chunk in which the two share a key
            gone = np.where(shared[row, first] == CHUNK, 0, same[row, first].argmin(axis=1))
            here = _one_key(signs[row, first], first, gone).view(np.int64) == self.key[x]
            keep = [k for k in np.flatnonzero(here).tolist() if self._shares_pivot(x[k], y[k])]
            a += self.names[x[keep]].tolist()
            b += self.names[y[keep]].tolist()
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def _cross_pairs(members: DataFrame, bound: int, percent: int) -> DataFrame:
    """Pairs (a, b) of one bucket that lie in different components, within the distance bound, and whose sizes
    allow the threshold. A pair that shares several buckets comes from the first of them only.

    Of two documents with the same pivot, the intersection is at most what both hold of the pivot and the smaller of
    what else they have and share with anyone; for copies of one text that is nearly the intersection itself.

    members: key, doc_id, component, sign, n_shingles, n_alone, pivot, held, extra (null if unknown). A bucket larger than a block is cut into blocks,
    and each pair of blocks is a group of its own. Groups lie one after another in a task, which holds a batch of rows and one group at most.
    """
    blocks = F.ceil(F.col("n") / BLOCK).cast("int")
    parts = 4 * int(members.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # the work grows faster than the bytes
    placed = members.join(members.groupBy("key").agg(F.count("*").alias("n")), "key")
    placed = placed.withColumn("own", F.pmod(F.xxhash64("doc_id"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    unknown = [
        F.coalesce("pivot", F.lit(-1).cast("long")).alias("pivot"),
        F.coalesce("held", F.lit(b"")).alias("held"),
        F.coalesce("extra", F.lit(0).cast("long")).alias("extra"),
        F.col("held").isNotNull().alias("known"),
    ]
    placed = placed.select(
        "key",
        F.least("own", "other").alias("i"),
        F.greatest("own", "other").alias("j"),
        "own",
        "doc_id",
        "component",
        "sign",
        "n_shingles",
        "n_alone",
        *unknown,
    )

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = None
        for batch in batches:
            rows = pa.Table.from_batches([batch]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([batch])])
            last = np.flatnonzero(np.logical_or.reduce([np.diff(np.array(rows.column(c))) != 0 for c in ("key", "i", "j")]))
            cut = int(last[-1]) + 1 if len(last) else 0  # the last group may go on in the next batch
            if cut:
                yield _Bucket(rows.slice(0, cut), bound, percent).pairs()
            rest = rows.slice(cut)
        if rest is not None and rest.num_rows:
            yield _Bucket(rest, bound, percent).pairs()

    grouped = placed.repartition(parts, "key", "i", "j").sortWithinPartitions("key", "i", "j")
    return grouped.mapInArrow(pairs, "a long, b long").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def _open(members: DataFrame) -> DataFrame:
    """Members (key, doc_id, component) of the buckets that hold several components."""
    several = members.groupBy("key").agg((F.min("component") < F.max("component")).alias("several")).where("several").select("key")
    return members.join(several, "key")


def _renamed(rows: DataFrame, roots: DataFrame) -> DataFrame:
    """Rows whose component is the root that (component, root) gives for it, where it gives one."""
    return rows.join(roots, "component", "left").withColumn("component", F.coalesce("root", "component")).drop("root")


def near_duplicates(docs: DataFrame, percent: int = 80, rounds: int = 2, id_col: str = "doc_id", text_col: str = "text", local: int = LOCAL) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every document; sets are linked if 100 * intersection >= percent * union.

    `rounds` is how many further pivots a bucket tries before all its pairs still apart are compared; the result doesn't depend on it.
    """
    m = chunks_for(percent / 100)
    signed = written(signed_sets(docs, CHUNK * m, id_col, text_col), "signed")
    classes = signed.where("doc_id is not null and n_shingles > 0").groupBy("digest", "sign", "n_shingles").agg(F.min("doc_id").alias("doc_id"))
    classes = written(classes, "classes")

    members = written(_members(classes, m), "members")
    wanted = members.select("doc_id").distinct()
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).join(wanted, "doc_id", "left_semi")
    texts = written(texts, "texts")

    def roots_of(links: DataFrame, named: DataFrame | None) -> DataFrame:
        """(component, root) after new links (a, b) of members that are named (doc_id, component), or their own components."""
        if named is not None:
            side = lambda c: named.select(F.col("doc_id").alias(c), F.col("component").alias(f"of_{c}"))
            links = links.join(side("a"), "a").join(side("b"), "b").select(F.col("of_a").alias("a"), F.col("of_b").alias("b"))
        return written(connected(links, local).select(F.col("doc_id").alias("component"), F.col("component").alias("root")), "roots")

    # Each member to the pivot with which it shares most buckets.
    votes = members.where("doc_id > pivot").groupBy("doc_id", "pivot").agg(F.count("*").alias("votes"))
    first = written(votes.groupBy("doc_id").agg(F.max_by("pivot", F.struct("votes", -F.col("pivot"))).alias("pivot")), "first")
    confirm = _Confirming(classes.withColumn("n_alone", F.lit(0).cast("long")), texts, m, percent)
    roots = roots_of(confirm(first.select(F.col("doc_id").alias("a"), F.col("pivot").alias("b"))), None)
    named = written(_renamed(wanted.withColumn("component", F.col("doc_id")), roots), "named")
    opened = written(_open(_renamed(members.select("key", "doc_id", F.col("doc_id").alias("component")), roots)), "open")
    discard(members, roots)

    # Shingles that no other text in an open bucket has can be in no intersection: texts with too many are done.
    doubtful = opened.select("doc_id").distinct()
    known = classes.join(doubtful, "doc_id", "left_semi").join(_alone(texts, doubtful), "doc_id", "left").withColumn("n_alone", F.coalesce("n_alone", F.lit(0)))
    known = written(
        known.where(100 * (F.col("n_shingles") - F.col("n_alone")) >= percent * F.col("n_shingles")).select("doc_id", "sign", "n_shingles", "n_alone"),
        "known",
    )
    confirm = _Confirming(known, texts, m, percent)
    opened, spent = written(_open(opened.join(known.select("doc_id"), "doc_id", "left_semi")), "open"), opened
    discard(spent)

    for k in range(rounds + 1):
        if opened.isEmpty():
            break
        if k == rounds:
            near_pivot = written(_against_pivot(texts, opened.select("doc_id").distinct(), first), "pivots")
            links = confirm.similar(_cross_pairs(opened.join(known, "doc_id").join(near_pivot, "doc_id", "left"), 2 * m - 1, percent))
        else:
            pick = opened.groupBy("key").agg(F.min_by(F.struct("doc_id", "component"), F.xxhash64("doc_id", F.lit(k))).alias("pick"))
            met = opened.join(pick, "key").where("component <> pick.component").groupBy("doc_id", F.col("pick.doc_id").alias("pivot")).agg(F.count("*").alias("votes"))
            best = met.groupBy("doc_id").agg(F.max_by("pivot", F.struct("votes", -F.col("pivot"))).alias("pivot"))
            links = confirm(best.select(F.greatest("doc_id", "pivot").alias("a"), F.least("doc_id", "pivot").alias("b")))
        links = written(links, "links")
        if links.isEmpty():
            continue
        roots, spent = roots_of(links, named), (named, opened)
        named = written(_renamed(named, roots), "named")
        if k < rounds:
            opened = written(_open(_renamed(opened, roots)), "open")
            discard(spent[1])
        discard(spent[0], roots, links)
    discard(texts, first, known, opened)

    names = classes.join(named, "doc_id", "left").select("digest", F.coalesce("component", "doc_id").alias("component"))
    both = signed.join(names, "digest", "left")
    inside = (F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()
    both = both.withColumn("component_id", F.when(inside, F.col("component")).otherwise(F.col("doc_id")))
    return both.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))
