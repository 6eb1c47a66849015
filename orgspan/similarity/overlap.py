"""Overlap of name lists: exact, and by trigram cosine with prefix and length filters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def trigrams(name: Column, n: int = 3) -> Column:
    """Distinct character n-grams; a shorter name is its own gram."""
    grams = F.transform(F.sequence(F.lit(1), F.length(name) - (n - 1)), lambda i: F.substring(name, i, F.lit(n)))
    return F.array_distinct(F.when(F.length(name) >= n, grams).otherwise(F.array(name)))


def measure(both: Column, a: Column, b: Column, kind: str) -> Column:
    """Cosine, Dice, Jaccard or overlap coefficient from set sizes."""
    return {"cosine": both / F.sqrt(a * b), "dice": 2 * both / (a + b), "jaccard": both / (a + b - both), "overlap": both / F.least(a, b)}[kind]


def exact_overlap(lists: DataFrame) -> DataFrame:
    """(x, y, matched): names of list x that list y has, for all pairs with any."""
    return _cells(lists).where("matched > 0").select("x", "y", "matched")


def _cells(lists: DataFrame, names: tuple[str, ...] = ()) -> DataFrame:
    """(x, y, matched, n): names that lists x and y share; n counts a null name too, which equals no other.

    Names are counted by the set of lists that hold them, and only sets make pairs. names, if given, are all lists: a set is then a number.
    """
    if 0 < len(names) < 63:
        bits = F.bit_or(F.coalesce(*[F.when(F.col("source") == s, F.lit(2**k).cast("long")) for k, s in enumerate(names)]))
        sets = lists.groupBy("official").agg(bits.alias("s")).groupBy("s").agg(F.count("official").alias("matched"), F.count("*").alias("n"))
        sets = sets.withColumn("s", F.array_compact(F.array(*[F.when(F.col("s").bitwiseAND(F.lit(2**k).cast("long")) != 0, F.lit(s)) for k, s in enumerate(names)])))
    else:
        held = lists.groupBy("official").agg(F.array_sort(F.collect_set("source")).alias("s"))  # at most one entry a list
        sets = held.groupBy("s").agg(F.count("official").alias("matched"), F.count("*").alias("n"))
    pairs = sets.select(F.explode("s").alias("x"), "s", "matched", "n").select("x", F.explode("s").alias("y"), "matched", "n")
    return pairs.groupBy("x", "y").agg(F.sum("matched").alias("matched"), F.sum("n").alias("n"))


def exact_with_ratio(lists: DataFrame, names: tuple[str, ...] = ()) -> DataFrame:
    """with_ratio of exact_overlap from one pass: what a list shares with itself is its size."""
    own = F.max(F.when(F.col("x") == F.col("y"), F.col("n")))  # over windows of a row a list
    out = _cells(lists, names).select("x", "y", "matched", own.over(W.partitionBy("x")).alias("n_x"), own.over(W.partitionBy("y")).alias("n_y"))
    return _rated(out.where("matched > 0"))


def fuzzy_pairs(names: DataFrame, percent: int = 80, plan: str = "prefix", name_col: str = "official") -> DataFrame:
    """(a, b, cosine): distinct names with trigram cosine of percent / 100 or more, a < b, by plan prefix, gram or cross.

    The comparison is in integers: 10000 * both^2 >= percent^2 * |a| * |b|.
    """
    sets = names.select(F.col(name_col).alias("name")).where("name <> ''").distinct().withColumn("grams", trigrams(F.col("name"))).withColumn("n", F.size("grams").cast("long"))
    enough = lambda both: 10_000 * both * both >= percent * percent * F.col("na") * F.col("nb")
    left, right = (lambda df, t: df.select(*[F.col(c).alias(t if c == "name" else f"{c}{t}" if c in ("n", "grams") else c) for c in df.columns]) for _ in "ab")
    if plan == "cross":
        pairs = left(sets, "a").join(right(sets, "b"), F.col("a") < F.col("b"))
        both = F.size(F.array_intersect("gramsa", "gramsb")).cast("long")
        return pairs.withColumn("both", both).where(enough(F.col("both"))).select("a", "b", measure(F.col("both"), F.col("na"), F.col("nb"), "cosine").alias("cosine"))
    slim = sets.select("name", "n", F.explode("grams").alias("gram"))
    if plan == "gram":
        pairs = left(slim, "a").join(right(slim, "b"), "gram").where("a < b").groupBy("a", "b", "na", "nb").agg(F.count("*").alias("both"))
        return pairs.where(enough(F.col("both"))).select("a", "b", measure(F.col("both"), F.col("na"), F.col("nb"), "cosine").alias("cosine"))
    counts = slim.groupBy("gram").agg(F.count("*").alias("f"))
    ranked = slim.join(counts, "gram").groupBy("name", "n").agg(F.transform(F.array_sort(F.collect_list(F.struct("f", "gram"))), lambda x: x["gram"]).alias("grams"))
    # the smallest admissible partner of n grams shares ceil(n * t^2) of them
    need = F.ceil(F.col("n") * percent * percent / F.lit(10_000)).cast("int")
    prefixes = ranked.select("name", "n", "grams", F.explode(F.slice("grams", F.lit(1), F.col("n").cast("int") - need + 1)).alias("gram"))
    slim_prefix = prefixes.select("name", "n", "gram")
    bound = (10_000 * F.least("na", "nb") >= percent * percent * F.greatest("na", "nb")) & (F.col("a") < F.col("b"))
    pairs = left(slim_prefix, "a").join(right(slim_prefix, "b"), "gram").where(bound).select("a", "b").distinct()
    full = pairs.join(left(sets, "a"), "a").join(right(sets, "b"), "b")
    both = F.size(F.array_intersect("gramsa", "gramsb")).cast("long")
    return full.withColumn("both", both).where(enough(F.col("both"))).select("a", "b", measure(F.col("both"), F.col("na"), F.col("nb"), "cosine").alias("cosine"))


def fuzzy_overlap(lists: DataFrame, percent: int = 80, plan: str = "prefix") -> DataFrame:
    """(x, y, matched): names of list x with a partner in list y, equal names included; one self-join for all pairs."""
    names = lists.select("source", "official").distinct()
    pairs = fuzzy_pairs(names, percent, plan).select("a", "b")
    same = names.select(F.col("official").alias("a"), F.col("official").alias("b")).distinct()
    both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).unionByName(same)
    x = names.select(F.col("source").alias("x"), F.col("official").alias("a"))
    y = names.select(F.col("source").alias("y"), F.col("official").alias("b"))
    return both.join(x, "a").join(y, "b").select("x", "y", "a").distinct().groupBy("x", "y").agg(F.count("*").alias("matched"))


def with_ratio(matched: DataFrame, lists: DataFrame) -> DataFrame:
    """matched with n_x, n_y and ratio = matched / (n_x + n_y - matched)."""
    sizes = lists.select("source", "official").distinct().groupBy("source").agg(F.count("*").alias("n"))
    out = matched.join(sizes.select(F.col("source").alias("x"), F.col("n").alias("n_x")), "x").join(sizes.select(F.col("source").alias("y"), F.col("n").alias("n_y")), "y")
    return _rated(out)


def _rated(out: DataFrame) -> DataFrame:
    return out.withColumn("ratio", F.round(F.col("matched") / (F.col("n_x") + F.col("n_y") - F.col("matched")), 6))


def lsh_pairs(names: DataFrame, percent: int = 80, bands: int = 24, rows: int = 2, name_col: str = "official") -> DataFrame:
    """fuzzy_pairs by bands of min-hashes and an exact check: a pair is lost with a chance of (1 - j^rows)^bands, j its Jaccard similarity.

    A cosine of 0.8 leaves a Jaccard similarity of 0.64 at least: 6e-6 with the numbers given.
    """
    sets = names.select(F.col(name_col).alias("name")).where("name <> ''").distinct().withColumn("grams", trigrams(F.col("name")))
    least = lambda seed: F.array_min(F.transform("grams", lambda g: F.xxhash64(g, F.lit(seed))))
    keys = F.array(*[F.xxhash64(F.lit(b), *[least(b * rows + r) for r in range(rows)]) for b in range(bands)])
    held = sets.select("name", F.size("grams").cast("long").alias("n"), F.explode(keys).alias("key"))
    a, b = held.select(F.col("name").alias("a"), F.col("n").alias("na"), "key"), held.select(F.col("name").alias("b"), F.col("n").alias("nb"), "key")
    bound = (10_000 * F.least("na", "nb") >= percent * percent * F.greatest("na", "nb")) & (F.col("a") < F.col("b"))
    pairs = a.join(b, "key").where(bound).select("a", "b", "na", "nb").distinct()
    both = F.size(F.array_intersect(trigrams(F.col("a")), trigrams(F.col("b")))).cast("long")
    return pairs.withColumn("both", both).where(10_000 * F.col("both") * F.col("both") >= percent * percent * F.col("na") * F.col("nb")).select("a", "b", measure(F.col("both"), F.col("na"), F.col("nb"), "cosine").alias("cosine"))
