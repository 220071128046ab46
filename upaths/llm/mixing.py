"""Mixing sources to target weights by pivotal dependent rounding, by DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from upaths.llm.common import materialize, table, word_count

#: Weights that sources take in turn, the share of all sizes to mix, and the most that a source may be repeated.
WEIGHTS, SHARE, CAP = (5, 2, 1), 1.5, 2.0
#: Units that one task folds together, and the levels of the reduction tree: FAN ** LEVELS units a source.
FAN, LEVELS = 128, 5
SEED = 20
#: Parts in which a source's units are ranked first.
SALT = 64
#: Type of a unit's key: 128 bits, so that no two units of a large corpus share one.
KEY = "struct<a:bigint,b:bigint>"
#: Mass this close to a whole number is whole.
EPS = 1e-9


def source_targets(sizes: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """sizes(source, size) -> (source, source_size, target), one row per source.

    Sources ordered by code point, null last, take the weights in turn. target = min(level * weight, cap * size) with
    the level at which the targets add up to share of all sizes: what capping frees goes to the others by weight. The
    level is found in closed form: with sources sorted by cap * size / weight, the capped ones are a prefix. The
    window holds one row per source, never a document.
    """
    by = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    n = len(weights)
    order = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(order) - 1, F.lit(n)) + 1).cast("int"))
    w = by.withColumn("weight", weight).withColumn("top", F.col("source_size") * cap)
    by_ratio = Window.orderBy((F.col("top") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    everything = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    after = by_ratio.rowsBetween(0, Window.unboundedFollowing)
    w = w.withColumn("want", F.sum("source_size").over(everything) * share)
    # level if all before this source are capped and this one and those after it are not
    w = w.withColumn("level", (F.col("want") - F.coalesce(F.sum("top").over(before), F.lit(0.0))) / F.sum("weight").over(after))
    fits = F.col("level") * F.col("weight") <= F.col("top")
    w = w.withColumn("rank", F.row_number().over(by_ratio))
    w = w.withColumn("level", F.min(F.when(fits, F.struct("rank", "level"))).over(everything)["level"])
    target = F.when(F.col("level").isNull(), F.col("top")).otherwise(F.least(F.col("level") * F.col("weight"), F.col("top")))
    return w.select("source", F.col("source_size").cast("long").alias("source_size"), target.cast("double").alias("target"))


def _fold(units: Column, level: int, seed: int) -> Column:
    """Pivotal rounding of an array of units (key, size, p), largest first: each step pairs the carried unit with the next.

    Size-weighted mass moves between the two, p by d / size each, in one of two directions, until one of them is 0
    or 1; the chance of a direction keeps each unit's expectation. The sum of size * p never changes, so only the last
    carried unit of the whole tree can miss the target. Result: the decided units, and the carried one.
    """
    unit = f"struct<key:{KEY},size:bigint,p:double>"
    start = F.struct(F.lit(None).cast(unit).alias("carry"), F.array().cast(f"array<struct<key:{KEY},copy:int>>").alias("done"))

    def step(acc: Column, u: Column) -> Column:
        a, b = acc["carry"], u
        sa, sb = a["size"].cast("double"), b["size"].cast("double")
        up = F.least((1 - a["p"]) * sa, b["p"] * sb)  # mass from b to a
        down = F.least(a["p"] * sa, (1 - b["p"]) * sb)  # mass from a to b
        draw = F.pmod(F.xxhash64(F.lit(seed), F.lit(level), a["key"], b["key"]), F.lit(1 << 52)) / float(1 << 52)
        moved = F.when(draw < down / (up + down), up).otherwise(-down)
        pa, pb = a["p"] + moved / sa, b["p"] - moved / sb
        whole = lambda p: (p < EPS) | (p > 1 - EPS)
        decided = lambda x, p: F.struct(x["key"].alias("key"), F.when(p > 0.5, 1).otherwise(0).alias("copy"))
        carried = lambda x, p: F.struct(x["key"].alias("key"), x["size"].alias("size"), p.alias("p"))
        nothing = F.lit(None).cast(unit)
        return (
            F.when(whole(b["p"]), F.struct(a.alias("carry"), F.array_append(acc["done"], decided(b, b["p"])).alias("done")))
            .when(a.isNull(), F.struct(carried(b, b["p"]).alias("carry"), acc["done"].alias("done")))
            .when(whole(pa) & whole(pb), F.struct(nothing.alias("carry"), F.concat(acc["done"], F.array(decided(a, pa), decided(b, pb))).alias("done")))
            .when(whole(pa), F.struct(carried(b, pb).alias("carry"), F.array_append(acc["done"], decided(a, pa)).alias("done")))
            .otherwise(F.struct(carried(a, pa).alias("carry"), F.array_append(acc["done"], decided(b, pb)).alias("done")))
        )

    return F.aggregate(units, start, step)


def _fold_pool(units: Column, p: Column, seed: int, others: Column | int = 0) -> Column:
    """Pivotal rounding of units (key, size), largest first, that all start with the same p: each is paired with the
    pool of all smaller ones, which share one p. `others` is the size of more units at the end of the pool.

    Mass moves between the unit and the pool until the unit is 0 or 1, or the pool is; the chance of a direction keeps
    the expectation of both. Size by size the pool shrinks, so what is left over at the end is a smallest unit, and
    a large one only where all others together do not weigh as much. Result: the decided units, the one left, and
    the p of the others.
    """
    unit = f"struct<key:{KEY},size:bigint,p:double>"
    left = F.aggregate(units, (F.lit(0) + others).cast("long"), lambda a, u: a + u["size"])
    start = F.struct(p.alias("p"), left.alias("left"), F.lit(None).cast(unit).alias("carry"), F.array().cast(f"array<struct<key:{KEY},copy:int>>").alias("done"))

    def step(acc: Column, u: Column) -> Column:
        size, rest = u["size"].cast("double"), (acc["left"] - u["size"]).cast("double")
        mass = acc["p"] * acc["left"]
        most, least = F.least(F.lit(1.0), mass / size), F.greatest(F.lit(0.0), (mass - rest) / size)
        draw = F.pmod(F.xxhash64(F.lit(seed), F.lit(0), u["key"]), F.lit(1 << 52)) / float(1 << 52)
        whole = (acc["p"] < EPS) | (acc["p"] > 1 - EPS)
        alone = rest <= 0
        mine = F.when(whole | alone, acc["p"]).when(draw * (most - least) < acc["p"] - least, most).otherwise(least)
        pool = F.when(whole | alone, acc["p"]).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), (mass - mine * size) / rest)))
        decided = (mine < EPS) | (mine > 1 - EPS)
        return F.struct(
            pool.alias("p"),
            (acc["left"] - u["size"]).alias("left"),
            F.when(decided, acc["carry"]).otherwise(F.struct(u["key"].alias("key"), u["size"].alias("size"), mine.alias("p"))).alias("carry"),
            F.when(decided, F.array_append(acc["done"], F.struct(u["key"].alias("key"), F.when(mine > 0.5, 1).otherwise(0).alias("copy")))).otherwise(acc["done"]).alias("done"),
        )

    return F.aggregate(units, start, step, lambda acc: F.struct(acc["carry"].alias("carry"), acc["done"].alias("done"), acc["p"].alias("p")))


def _round(units: DataFrame, level: int, seed: int, fan: int) -> DataFrame:
    """(source, n_units, key, size, p) -> (source, n_units, done, carry): one fold per chunk of about fan units."""
    chunks = F.greatest(F.lit(1), F.ceil(F.col("n_units") / float(fan ** (level + 1))))
    chunk = F.when(chunks == 1, F.lit(0).cast("long")).otherwise(F.pmod(F.xxhash64(F.lit(seed + 1 + level), F.col("key")), chunks.cast("long")))
    dealt = units.withColumn("chunk", chunk)
    if level == 0:  # units of a source start with one p
        pools = dealt.groupBy("source", "n_units", "chunk", "p").agg(F.array_sort(F.collect_list(F.struct((-F.col("size")).alias("neg"), "key"))).alias("us"))
        us = F.transform("us", lambda u: F.struct(u["key"].alias("key"), (-u["neg"]).alias("size")))
        return pools.withColumn("us", us).select("source", "n_units", _fold_pool(F.col("us"), F.col("p"), seed).alias("r")).select("source", "n_units", "r.done", "r.carry")
    grouped = dealt.groupBy("source", "n_units", "chunk").agg(F.array_sort(F.collect_list(F.struct((-F.col("size")).alias("neg"), "key", "p"))).alias("us"))
    us = F.transform("us", lambda u: F.struct(u["key"].alias("key"), (-u["neg"]).alias("size"), u["p"].alias("p")))
    return grouped.select("source", "n_units", _fold(us, level, seed).alias("r")).select("source", "n_units", "r.done", "r.carry")


def _heads(units: DataFrame, seed: int, fan: int) -> DataFrame:
    """(source, n_units, done, carry, p): the `fan` largest units of each source decided, and the p that is left for its others.

    The largest are the first of the first of each salt, so that no task sorts a source.
    """
    totals = units.groupBy("source", "n_units", F.col("p").alias("p0")).agg(F.sum("size").alias("all"))
    by = [F.desc("size"), F.asc("key")]
    salted = Window.partitionBy("source", "n_units", "p", F.pmod(F.xxhash64(F.lit(seed + 99), F.col("key")), F.lit(SALT))).orderBy(*by)
    top = units.withColumn("r", F.row_number().over(salted)).where(F.col("r") <= fan)
    top = top.withColumn("r", F.row_number().over(Window.partitionBy("source", "n_units", "p").orderBy(*by))).where(F.col("r") <= fan)
    packed = top.groupBy("source", "n_units", "p").agg(F.array_sort(F.collect_list(F.struct((-F.col("size")).alias("neg"), "key"))).alias("us"), F.sum("size").alias("held"))
    us = F.transform("us", lambda u: F.struct(u["key"].alias("key"), (-u["neg"]).alias("size")))
    packed = packed.select("source", "n_units", "p", us.alias("us"), "held").alias("h").join(totals.alias("t"), F.col("h.source").eqNullSafe(F.col("t.source")) & (F.col("h.n_units") == F.col("t.n_units")) & (F.col("p") == F.col("p0")))
    return packed.select("h.source", "h.n_units", "p0", _fold_pool(F.col("us"), F.col("p"), seed, F.col("all") - F.col("held")).alias("r")).select("source", "n_units", "p0", "r.done", "r.carry", "r.p")


def dependent_rounding(units: DataFrame, seed: int = SEED, fan: int = FAN, levels: int = LEVELS) -> DataFrame:
    """units(source, n_units, key, size, p) with unique keys -> (key, copy): p rounded to 0 or 1.

    First the largest units of a source, against the pool of all its others. Then chunks of the others fold on their
    own; the units they leave over meet at the next level of the tree, fan to one, up to one a source, which is rounded
    to the nearer whole so that the source's mass comes as near its target as that unit allows. Chunks are dealt by a
    hash of the key, so the largest source spreads like any other.
    """
    units = units.where(F.col("size") > 0)
    heads = materialize(_heads(units, seed, fan), "mix-heads")
    decided = heads.select(F.explode("done").alias("d"))
    apart = heads.select(F.explode(F.concat("done.key", F.when(F.col("carry").isNotNull(), F.array("carry.key")).otherwise(F.array().cast(f"array<{KEY}>")))).alias("key"))
    rest = units.join(apart, "key", "left_anti").alias("u").join(heads.select("source", "n_units", "p0", F.col("p").alias("p1")).alias("h"), F.col("u.source").eqNullSafe(F.col("h.source")) & (F.col("u.n_units") == F.col("h.n_units")) & (F.col("u.p") == F.col("p0")))
    first = materialize(_round(rest.select("u.source", "u.n_units", "key", "size", F.col("p1").alias("p")), 0, seed, fan), "mix")
    done = decided.unionByName(first.select(F.explode("done").alias("d")))
    left = lambda df: df.where(F.col("carry").isNotNull()).select("source", "n_units", "carry")
    carried = left(first).unionByName(left(heads))
    for level in range(1, levels):  # one small table a level; up to fan ** levels units a source
        most = carried.groupBy("source", "n_units").count().agg(F.max("count")).first()[0]
        if (most or 0) <= 1:
            break
        folded = materialize(_round(carried.select("source", "n_units", "carry.*"), level, seed, fan), "mix")
        done = done.unionByName(folded.select(F.explode("done").alias("d")))
        carried = left(folded)
    nearest = F.when(F.col("carry.p") >= 0.5, 1).otherwise(0)
    last = carried.select(F.struct(F.col("carry.key").alias("key"), nearest.alias("copy")).alias("d"))
    return done.unionByName(last).select("d.*")


def mix_sources(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = SEED, fan: int = FAN) -> DataFrame:
    """(id, source, size, source_size, target, n_rows, copies): how often each document enters the mix.

    Size: words of the text, 0 for null. A source takes target / source_size of each of its documents: the whole part
    as copies of all of them, the rest by dependent rounding, so its words differ from the target by less than one
    document, a small one wherever the others of its chunk outweigh the large ones. Rows alike in id, source and size are one unit of n_rows rows that get the same copies. Null sources
    are one source, null ids are ids of their own kind; documents of size 0 get the whole part. An empty table gives
    no rows.
    """
    sized = docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"))
    entities = sized.groupBy("id", "source", "size").agg(F.count(F.lit(1)).alias("n_rows"))
    units = materialize(entities.withColumn("key", F.struct(*[F.xxhash64(F.lit(k), "id", "source", "size", F.col("id").isNull(), F.col("source").isNull()).alias(n) for k, n in ((1, "a"), (2, "b"))])), "mix-units")
    targets = source_targets(units.select("source", (F.col("size") * F.col("n_rows")).alias("size")))
    counts = units.groupBy("source").agg(F.count(F.lit(1)).alias("n_units"))
    per_source = targets.alias("t").join(counts.alias("c"), F.col("t.source").eqNullSafe(F.col("c.source"))).select("t.*", "n_units")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    whole = F.floor(rate + EPS)
    per_source = per_source.withColumn("whole", whole).withColumn("p", F.greatest(F.lit(0.0), rate - whole))
    # one row per source against the units of a source: a split of the large side by AQE, or a broadcast below Spark's own limit
    full = units.alias("u").join(per_source.alias("s"), F.col("u.source").eqNullSafe(F.col("s.source"))).select("u.*", "source_size", "target", "n_units", "whole", "p")
    rounded = dependent_rounding(full.select("source", "n_units", "key", (F.col("size") * F.col("n_rows")).alias("size"), "p"), seed, fan)
    out = full.join(rounded, "key", "left")
    return out.select("id", "source", "size", "source_size", "target", "n_rows", (F.col("whole") + F.coalesce("copy", F.lit(0))).cast("long").alias("copies"))


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix_sources(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    rows = mixed.withColumn("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n_rows"))))
    return rows.select(F.col("id").alias("doc_id"), "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))
