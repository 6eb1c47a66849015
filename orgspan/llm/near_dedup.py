"""MinHash near-dedup by HyperMinHash: compressed registers, banding, corrected estimate, exact verification.

A document's set is its distinct word shingles. Documents of equal sets form a class, which one row
stands for from then on. Every class gets `bands * rows` buckets; a bucket keeps the least of its
own hash over the set as a register of 16 bits: the count of leading zeros (6 bits) and the next 10
bits (mantissa). Equal registers in all rows of a band make two classes candidates. The
share of equal registers, corrected for those that collide by chance, estimates the Jaccard
similarity and discards candidates far below the threshold; all others are verified on full sets.

Large groups: in buckets of up to `small` classes all pairs are made. A larger bucket first links
each class to its neighbours in an order by hash, and again in other orders as long as a round at
least halves the pairs of different components that are left. All the pairs still left are then
compared exactly: a bucket is cut into blocks, every two blocks meet in a task of their own, and the
sizes of all intersections of their full sets come from products of 0/1 matrices. A group linked
through and through is found by the neighbours, and its classes meet those of other components only;
work grows with the square of a bucket only where its classes stay different. Keys that hold more
than a thousandth of all rows (at most a thousand by definition) are joined by broadcast instead of
being shuffled to one task.

Components of up to two million links come from one task's union-find; of more, from least labels
with pointer jumping, in a number of rounds that grows with the logarithm of the longest chain; all of it stays in tables of the shared folder.

Defined results: a null text or one without words has an empty set: no links, its own component.
Fewer words than a shingle make one shingle of the whole. Rows of equal id are separate members of
one component when their sets are equal; otherwise each row reports its own set's component. Null
ids count as the smallest id.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from orgspan.llm.common import LOWER_BYTES, arrow_schema, id_back, id_of, ids_and_bodies, packed, read, stored, unpacked

SETS = "id long, s1 long, s2 long, n long, shingles binary"
SIGNED = "id long, s1 long, s2 long, n long, registers binary"
#: Classes whose ids are broadcast to pick their texts; more of them are joined by a shuffle.
FEW_CLASSES = 500_000
MANTISSA = 10


def shingle_hashes(body: bytes, size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's shingles."""
    words = body.translate(LOWER_BYTES).split()
    if not words:
        return np.empty(0, np.uint64)
    code: dict[bytes, int] = {}
    hashes = np.fromiter((code[w] if w in code else code.setdefault(w, xxhash.xxh3_64_intdigest(w)) for w in words), np.uint64, len(words))
    size = min(size, len(words))
    mixed = np.full(len(words) - size + 1, size, np.uint64)
    for k in range(size):
        mixed = mix(mixed * np.uint64(0x9E3779B97F4A7C15) + hashes[k : len(words) - size + 1 + k])
    return np.unique(mixed)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def compressed(least: np.ndarray) -> np.ndarray:
    """Leading zeros (6 bits) and the bits after the first one (10) of each least hash."""
    low = np.maximum(least, np.uint64(1))
    zeros = 63 - np.floor(np.log2(low.astype(np.float64))).astype(np.int64)
    zeros = np.clip(zeros, 0, 63)
    zeros += ((low << zeros.astype(np.uint64)) >> np.uint64(63)) == 0  # float rounding put it one too low
    rest = (low << np.minimum(zeros, 63).astype(np.uint64)) << np.uint64(1)
    return ((zeros << MANTISSA) | (rest >> np.uint64(64 - MANTISSA)).astype(np.int64)).astype(np.uint16)


def registers(shingles: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """One register a bucket; each bucket has a hash of its own (an odd multiplier and an offset)."""
    least = np.full(len(seeds), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), 4096):
        block = shingles[at : at + 4096]
        hashed = block[None, :] * seeds[:, :1] + seeds[:, 1:]
        least = np.minimum(least, hashed.min(1))
    return compressed(least)


def seeds_of(count: int) -> np.ndarray:
    raw = mix(np.arange(1, 2 * count + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).reshape(count, 2)
    raw[:, 0] |= np.uint64(1)
    return raw


def estimate(equal: Column, count: int) -> Column:
    """Jaccard from equal registers, less those that differing minima share by chance."""
    chance = F.lit(2.0 / 3 / 2**MANTISSA)
    return (equal / F.lit(float(count)) - chance) / (1 - chance)


def names_of(sets: list[np.ndarray]) -> np.ndarray:
    return np.frombuffer(b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets), "<i8").reshape(-1, 2)


def shingle_sets(docs: DataFrame, size: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, s1, s2, n, shingles): the set, its size and its 128-bit name."""
    schema = arrow_schema(SETS)

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_hashes(b, size) for b in batch.column("body").to_pylist()]
            names = names_of(sets)
            yield pa.record_batch([batch.column("id"), names[:, 0].copy(), names[:, 1].copy(), pa.array([len(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], schema=schema)

    return ids_and_bodies(docs, id_col, text_col).mapInArrow(emit, SETS)


def signed_sets(docs: DataFrame, size: int, count: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, s1, s2, n, registers): name, size and compressed registers of the set, without the set."""
    seeds, schema = seeds_of(count), arrow_schema(SIGNED)

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_hashes(b, size) for b in batch.column("body").to_pylist()]
            names = names_of(sets)
            known: dict[tuple[int, int], bytes] = {}
            regs = []
            for name, one in zip(map(tuple, names.tolist()), sets, strict=True):
                if name not in known:
                    known[name] = registers(one, seeds).tobytes() if len(one) else b""
                regs.append(known[name])
            yield pa.record_batch([batch.column("id"), names[:, 0].copy(), names[:, 1].copy(), pa.array([len(s) for s in sets], pa.int64()), pa.array(regs, pa.binary())], schema=schema)

    return ids_and_bodies(docs, id_col, text_col).mapInArrow(emit, SIGNED)


def sets_of(docs: DataFrame, wanted: DataFrame, size: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(c, shingles) of the wanted classes (c, id, s1, s2), from their texts read again."""
    few = wanted.count() <= FEW_CLASSES
    sized = (lambda df: F.broadcast(df)) if few else (lambda df: df)
    texts = ids_and_bodies(docs, id_col, text_col).join(sized(wanted.select("id").distinct()), "id", "left_semi")
    rows = shingle_sets(texts, size, "id", "body").join(sized(wanted), ["id", "s1", "s2"])
    return rows.groupBy("c").agg(F.first("shingles").alias("shingles"))  # rows of equal id and set are one class


def join_hot(left: DataFrame, right: DataFrame, left_on: list[str], right_on: list[str], values: list[str], weight: str, total: int) -> DataFrame:
    """left with the values of right (unique on right_on); keys of over total / 1000 rows of left (column `weight` of right) by broadcast."""
    keys = [f"_k{i}" for i in range(len(left_on))]
    pick = lambda df, tag: df.select(*[F.col(c).alias(k) for c, k in zip(right_on, keys, strict=True)], *[F.col(v).alias(f"{tag}{v}") for v in values])
    hot, rest = F.col(weight) * 1000 > total, F.col(weight) * 1000 <= total
    first = left.select("*", *[F.col(c).alias(k) for c, k in zip(left_on, keys, strict=True)]).join(F.broadcast(pick(right.where(hot), "_hot_").withColumn("_hot", F.lit(1))), keys, "left")
    # rows already served spread over all tasks
    spread = first.withColumn("_s", F.when(F.col("_hot") == 1, F.monotonically_increasing_id()).otherwise(F.lit(-1).cast("long")))
    second = spread.join(pick(right.where(rest), "_rest_").withColumn("_s", F.lit(-1).cast("long")), [*keys, "_s"], "left")
    return second.select(*[F.col(c) for c in left.columns], *[F.coalesce(F.col(f"_hot_{v}"), F.col(f"_rest_{v}")).alias(v) for v in values])


def band_members(signatures: DataFrame, bands: int, rows: int) -> DataFrame:
    """(key, c, n): a row a band of each class, keyed by the hash of the band's registers."""
    keys = F.array(*[F.xxhash64(F.substring("registers", 2 * rows * b + 1, 2 * rows), F.lit(b)) for b in range(bands)])
    return signatures.select(F.explode(keys).alias("key"), "c", "n")


def candidates(members: DataFrame, parts: DataFrame, turn: int, small: int) -> DataFrame:
    """(a, b): pairs of one bucket and different components; neighbours in an order by hash, in small buckets all pairs.

    members: (key, c, n), parts: (c, p). Hot buckets spread by salt: the order is first cut into
    sections by the top bits of the hash, and sections are chained to the next by their ends.
    """
    order = F.xxhash64("c", F.lit(turn))
    rows = members.join(parts, "c") if parts is not None else members.withColumn("p", F.col("c"))
    rows = rows.withColumn("o", order)
    sizes = rows.groupBy("key").agg(F.count("*").alias("m"), F.min("p").alias("lo"), F.max("p").alias("hi")).where("lo < hi")
    section = 4000  # a bucket over this size is spread over sections
    few = sizes.where(F.col("m") <= small).select("key")
    listed = rows.join(few, "key", "left_semi").groupBy("key").agg(F.collect_list(F.struct("c", "n", "p")).alias("g"))  # at most `small` rows
    a, b = F.col("x"), F.col("y")
    pairs = listed.select(F.explode("g").alias("x"), "g").select("x", F.explode("g").alias("y"))
    few_pairs = pairs.where((a["c"] < b["c"]) & (a["p"] != b["p"])).select(a["c"].alias("a"), b["c"].alias("b"), a["n"].alias("na"), b["n"].alias("nb"))
    many = sizes.where(F.col("m") > small).select("key", "m")
    large = rows.join(many, "key").withColumn("sections", F.greatest(F.lit(1), F.ceil(F.col("m") / section)).cast("long"))
    large = large.withColumn("section", F.pmod("o", "sections"))
    w = W.partitionBy("key", "section").orderBy("o", "c")
    chained = large.select("key", "section", "sections", "c", "n", "p", "o", *[F.lead(x).over(w).alias(f"next_{x}") for x in ("c", "n", "p")])
    ends = large.where("sections > 1").groupBy("key", "section").agg(F.min_by(F.struct("c", "n", "p"), F.struct("o", "c")).alias("e"))
    we = W.partitionBy("key").orderBy("section")
    joined = ends.select(F.col("e.c").alias("c"), F.col("e.n").alias("n"), F.col("e.p").alias("p"), *[F.lead(f"e.{x}").over(we).alias(f"next_{x}") for x in ("c", "n", "p")])
    chain = chained.select("c", "n", "p", "next_c", "next_n", "next_p").unionByName(joined).where("next_c is not null and p <> next_p")
    chain = chain.select(F.least("c", "next_c").alias("a"), F.greatest("c", "next_c").alias("b"), F.when(F.col("c") < F.col("next_c"), F.col("n")).otherwise(F.col("next_n")).alias("na"), F.when(F.col("c") < F.col("next_c"), F.col("next_n")).otherwise(F.col("n")).alias("nb"))
    return few_pairs.unionByName(chain)


def verified(pairs: DataFrame, sets: Callable[[DataFrame], DataFrame], signatures: DataFrame, count: int, percent: int, margin: float) -> DataFrame:
    """The pairs (a, b) that reach the threshold on full sets; those whose estimate is far below are not compared.

    sets gives (c, shingles) of a DataFrame of classes (c): only classes of a possible pair send their sets.
    """

    @F.arrow_udf("int")
    def equal_registers(x: pa.Array, y: pa.Array) -> pa.Array:
        return pa.array([int((np.frombuffer(p, np.uint16) == np.frombuffer(q, np.uint16)).sum()) for p, q in zip(x.to_pylist(), y.to_pylist(), strict=True)], pa.int32())

    @F.arrow_udf("boolean")
    def linked(x: pa.Array, y: pa.Array) -> pa.Array:
        out = []
        for p, q in zip(x.to_pylist(), y.to_pylist(), strict=True):
            p, q = np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64)
            both = len(np.intersect1d(p, q, assume_unique=True))
            out.append(100 * both >= percent * (len(p) + len(q) - both))
        return pa.array(out, pa.bool_())

    possible = pairs.where((100 * F.least("na", "nb") >= percent * F.greatest("na", "nb"))).select("a", "b").distinct()
    side = lambda df, name, value: df.select(F.col("c").alias(name), F.col(value).alias(f"{value}_{name}"))
    near = possible.join(side(signatures, "a", "registers"), "a").join(side(signatures, "b", "registers"), "b")
    near = near.withColumn("e", equal_registers("registers_a", "registers_b")).where(estimate(F.col("e"), count) >= percent / 100 - margin).select("a", "b")
    near = stored(near)
    full_sets = sets(near.select(F.explode(F.array("a", "b")).alias("c")).distinct())
    full = near.join(side(full_sets, "a", "shingles"), "a").join(side(full_sets, "b", "shingles"), "b")
    return full.withColumn("ok", linked("shingles_a", "shingles_b")).where("ok").select("a", "b")


def overlaps(left: list[np.ndarray], right: list[np.ndarray], width: int = 2048) -> np.ndarray:
    """Sizes of the intersections of all left with all right sets (distinct 64-bit shingles)."""
    shared = np.intersect1d(np.unique(np.concatenate(left)), np.unique(np.concatenate(right)), assume_unique=True)

    def cells(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        row, flat = np.repeat(np.arange(len(sets)), [len(s) for s in sets]), np.concatenate(sets)
        at = np.searchsorted(shared, flat)
        held = at < len(shared)
        held[held] = shared[at[held]] == flat[held]
        order = np.argsort(at[held], kind="stable")
        return row[held][order], at[held][order]

    out = np.zeros((len(left), len(right)), np.float64)
    (lr, lc), (rr, rc) = cells(left), cells(right)
    for at in range(0, len(shared), width):
        dense = []
        for count, row, col in ((len(left), lr, lc), (len(right), rr, rc)):
            lo, hi = np.searchsorted(col, (at, at + width))
            one = np.zeros((count, min(width, len(shared) - at)), np.float32)
            one[row[lo:hi], col[lo:hi] - at] = 1
            dense.append(one)
        out += dense[0] @ dense[1].T
    return out.astype(np.int64)


def left_over(members: DataFrame, parts: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """(rows (key, c, n, p), groups (key, p, g, s), pairs): what is in buckets of several components, and their pairs of different ones."""
    rows = stored(members.join(parts, "c"))
    groups = stored(rows.groupBy("key", "p").agg(F.count("*").alias("g"), F.sum("n").alias("s")))
    open_ = groups.groupBy("key").agg(F.sum("g").alias("m"), F.sum(F.col("g") * F.col("g")).alias("q")).where("m * m > q")
    pairs = open_.agg(F.sum(((F.col("m") * F.col("m") - F.col("q")) / 2).cast("long"))).first()[0] or 0
    keys = open_.select("key")
    return rows.join(keys, "key", "left_semi"), groups.join(keys, "key", "left_semi"), pairs


def compared(rows: DataFrame, groups: DataFrame, sets: Callable[[DataFrame], DataFrame], percent: int, most: int = 1000, weight: int = 1_000_000) -> DataFrame:
    """(a, b): links that join all components holding a pair of one bucket that reaches the threshold; every pair of different components is compared.

    A component of over `most` classes or `weight` shingles in a bucket has blocks of its own, which do not meet each other;
    the other classes of the bucket share mixed blocks, which meet all blocks. Where a class falls is decided by its hash.
    """
    pieces = F.greatest(F.lit(1), F.ceil(F.col("g") / most), F.ceil(F.col("s") / weight)).cast("long")
    big = (F.col("g") > most) | (F.col("s") > weight)
    cuts = groups.withColumn("own", F.when(big, F.col("p")).otherwise(F.lit(-1).cast("long"))).groupBy("key", "own").agg(F.sum("g").alias("g"), F.sum("s").alias("s")).withColumn("pieces", pieces)
    cuts = stored(cuts.select("key", "own", "pieces"))
    blocks = cuts.select("key", "own", F.explode(F.sequence(F.lit(0).cast("long"), F.col("pieces") - 1)).alias("piece"))
    x, y = (blocks.select("key", F.struct("own", "piece").alias(name)) for name in ("x", "y"))
    meet = x.join(y, "key").where((F.col("x") <= F.col("y")) & ((F.col("x.own") != F.col("y.own")) | (F.col("x.own") < 0)))
    sides = meet.select("key", "x", "y", F.explode(F.when(F.col("x") == F.col("y"), F.array(F.lit(0))).otherwise(F.array(F.lit(0), F.lit(1)))).alias("side"))
    sides = sides.select("key", F.when(F.col("side") == 0, F.col("x")).otherwise(F.col("y")).alias("z"), "x", "y", "side").select("key", "z.own", "z.piece", "x", "y", "side")
    own = groups.select("key", "p", F.when(big, F.col("p")).otherwise(F.lit(-1).cast("long")).alias("own"))
    placed = rows.join(own, ["key", "p"]).join(cuts, ["key", "own"]).withColumn("piece", F.pmod(F.xxhash64("c", F.lit(77)), F.col("pieces")))
    full = placed.select("key", "own", "piece", "c", "p").join(sets(rows.select("c").distinct()), "c")
    dealt = full.join(sides, ["key", "own", "piece"]).select("key", "x", "y", "side", "c", "p", "shingles")

    def links(table: pa.Table) -> pa.Table:
        side, c, p = (table.column(k).to_numpy() for k in ("side", "c", "p"))
        held = [np.frombuffer(b, np.uint64) for b in table.column("shingles").to_pylist()]
        left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        alone = table.column("x")[0] == table.column("y")[0]
        if alone:
            right = left
        out: list[tuple[int, int]] = []
        if len(left) and len(right):
            sizes = np.array([len(h) for h in held])
            both = overlaps([held[k] for k in left], [held[k] for k in right])
            hit = (100 * both >= percent * (sizes[left][:, None] + sizes[right][None, :] - both)) & (p[left][:, None] != p[right][None, :])
            root: dict[int, int] = {}

            def find(k: int) -> int:
                while root.setdefault(k, k) != k:
                    root[k] = root[root[k]]
                    k = root[k]
                return k

            for i, j in np.argwhere(np.triu(hit) if alone else hit).tolist():
                a, b = find(int(p[left[i]])), find(int(p[right[j]]))
                if a != b:  # links within what this task has joined already say nothing new
                    root[a] = b
                    out.append((int(c[left[i]]), int(c[right[j]])))
        return pa.table([pa.array([min(k) for k in out], pa.int64()), pa.array([max(k) for k in out], pa.int64())], names=["a", "b"])

    return dealt.groupBy("key", "x", "y").applyInArrow(links, "a long, b long").distinct()


def united(links: DataFrame) -> DataFrame:
    """(c, p) of a bounded number of links, by one task's union-find."""

    def unite(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for batch in batches:
            for a, b in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True):
                a, b = root(parent.setdefault(a, a)), root(parent.setdefault(b, b))
                parent[max(a, b)] = min(a, b)
        yield pa.record_batch([pa.array(list(parent), pa.int64()), pa.array([root(x) for x in parent], pa.int64())], names=["c", "p"])

    return stored(links.select("a", "b").coalesce(1).mapInArrow(unite, "c long, p long"))


def components(links: DataFrame, in_task: int = 2_000_000) -> DataFrame:
    """(c, p): of every linked class the least class it can reach; beyond `in_task` links by rounds of joins."""
    if links.limit(in_task + 1).count() <= in_task:
        return united(links)
    both = stored(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = stored(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("p")).withColumnRenamed("a", "c"))
    total = labels.count()
    while total:
        nearby = both.join(labels.select(F.col("c").alias("b"), "p"), "b").groupBy("a").agg(F.min("p").alias("q"))
        lower = stored(labels.join(nearby.withColumnRenamed("a", "c"), "c").select("c", F.least("p", "q").alias("p"), F.col("p").alias("old")))
        use = lower.groupBy("p").agg(F.count("*").alias("weight")).withColumnRenamed("p", "c")
        target = lower.select("c", F.col("p").alias("jump")).join(use, "c")
        jumped = join_hot(lower, target, ["p"], ["c"], ["jump"], "weight", total)
        after = stored(jumped.select("c", F.least("p", F.coalesce("jump", "p")).alias("p"), "old"))
        changed = after.where("p <> old").limit(1).count()
        labels = after.select("c", "p")
        if not changed:
            break
    return labels


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, bands: int = 32, rows: int = 4, small: int = 12, margin: float = 0.2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n, component) of every row of docs; ids are the smallest long where null."""
    signed = stored(signed_sets(docs, size, bands * rows, id_col, text_col))
    total = signed.count()
    name = ["s1", "s2"]
    grouped = signed.where("n > 0").groupBy(*name).agg(F.min("id").alias("low"), F.count("*").alias("weight"), F.min("n").alias("n"), F.first("registers").alias("registers"))
    # One row stands for a class: that of its least id; where one id has several texts, classes stay apart by name.
    classes = stored(grouped.withColumn("c", F.monotonically_increasing_id()))
    signatures = classes.select("c", "n", "registers")
    every = band_members(signatures, bands, rows)
    crowded = every.groupBy("key").agg(F.count("*").alias("m")).where("m > 1").select("key")
    members = stored(every.join(crowded, "key", "left_semi"))

    def full_sets(wanted: DataFrame) -> DataFrame:
        rows_ = classes.join(wanted, "c", "left_semi").select("c", F.col("low").alias("id"), *name)
        return sets_of(docs, stored(rows_), size, id_col, text_col)

    found = stored(verified(candidates(members, None, 0, small), full_sets, signatures, bands * rows, percent, margin))
    links, parts = (found, components(found)) if found.limit(1).count() else (None, None)
    large = stored(members.join(members.groupBy("key").agg(F.count("*").alias("m")).where(F.col("m") > small).select("key"), "key", "left_semi"))
    turn, before = 0, None
    while True:
        known = large.select("c").distinct()
        known = known.withColumn("p", F.col("c")) if parts is None else known.join(parts, "c", "left").select("c", F.coalesce("p", "c").alias("p"))
        rest, groups, pairs = left_over(large, known)
        if not pairs:
            break
        last = before is not None and 2 * pairs > before
        turn, before = turn + 1, pairs
        if last:
            more = compared(rest, groups, full_sets, percent)
        else:
            more = verified(candidates(rest.select("key", "c", "n"), known, turn, 1), full_sets, signatures, bands * rows, percent, margin)
        found = stored(more)
        if found.limit(1).count():
            links = found if links is None else stored(links.unionByName(found))
            parts = components(links)
        if last:
            break
    named = classes.select(*name, "c", "low", "weight")
    if parts is not None:
        named = named.join(parts, "c", "left").withColumn("p", F.coalesce("p", "c"))
        least = named.groupBy("p").agg(F.min("low").alias("component"), F.count("*").alias("members"))
        named = join_hot(named, least, ["p"], ["p"], ["component"], "members", total)
    else:
        named = named.withColumn("component", F.col("low"))
    named = stored(named.select(*name, "component", "weight"))
    rows_ = join_hot(signed.select("id", *name, "n"), named, name, name, ["component"], "weight", total)
    return rows_.select("id", "n", F.coalesce("component", "id").alias("component"))


def keep_one(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs whose id is their component's, as they are."""
    found = near_duplicates(docs, size, percent, id_col=id_col, text_col=text_col)
    keep = found.where("id = component").select("id").distinct()
    return docs.select(packed(docs).alias("row"), id_of(id_col).alias("id")).join(keep, "id", "left_semi").select(*unpacked(docs, "row"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(read(spark, sf_dir, "documents").select("doc_id", "text"), size=2)
    return found.select(id_back(F.col("id")).alias("doc_id"), F.col("n").alias("n_shingles"), id_back(F.col("component")).alias("component_id"), (F.col("id") == F.col("component")).alias("kept"))


NAME = "op3_near_dedup"
SQL = r"""
with recursive d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as (select doc_id, case when len(w) = 0 then [] when len(w) = 1 then [w[1]] else list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) end as g from d),
e as (select doc_id, len(g) as n, unnest(g) as x from s),
links as (select a.doc_id as a, b.doc_id as b from e a join e b on a.x = b.x and a.doc_id <> b.doc_id and 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n) group by a.doc_id, b.doc_id having 100 * count(*) >= 80 * (any_value(a.n) + any_value(b.n) - count(*))),
reach as (select a as doc_id, b as r from links union select reach.doc_id, links.b from reach join links on reach.r = links.a)
select s.doc_id, cast(len(g) as bigint) as n_shingles, least(s.doc_id, coalesce(min(r), s.doc_id)) as component_id, least(s.doc_id, coalesce(min(r), s.doc_id)) = s.doc_id as kept
from s left join reach on s.doc_id = reach.doc_id group by s.doc_id, g
"""
