"""Mixing sources to target weights by pivotal dependent rounding, in DataFrame operations only.

Each document of a source has the copy rate target / source_size. The whole part is taken as whole
copies; the fractional parts are rounded together. Two fractional documents i and j exchange mass
(words = size x probability): either i gains what j loses until one of them is at 0 or 1, or the
other way round, with odds that keep each expectation. The exchanged mass is equal, so the source's
expected words stay exactly as they are. Documents meet in small random chunks; every chunk leaves
at most one fractional document, and these residuals meet again in the next level of the tree, so
no task ever sees a whole source.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch.llm.common import broadcast_if, materialize

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
MOST_COPIES = 3
#: Documents that meet in one chunk of the first level, and residuals in one of the later levels.
LEAF, FAN_IN = 16, 12
MOST_BROADCAST_SOURCES = 100_000


def source_targets(stats: DataFrame, weights=WEIGHTS, most: int = MOST_COPIES) -> DataFrame:
    """Targets of each source: ``source, source_size`` -> plus ``target double``.

    Weights repeat over the sources in code point order, null last. The targets share the total of
    all sizes by weight; a target stops at ``most`` times its source's size and the excess goes to
    the others by weight. The level is found in closed form: sorted by cap / weight, the capped
    sources are a prefix. One row for each source, so one window over them is small.
    """
    order = W.orderBy(F.col("source").isNull(), F.col("source"))
    turn = F.array(*[F.lit(float(x)) for x in weights])
    s = stats.withColumn("_w", F.element_at(turn, ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int")))
    s = s.withColumn("_cap", F.col("source_size").cast("double") * most)
    by = W.orderBy(F.col("_cap") / F.col("_w"), F.col("source").isNull(), F.col("source"))
    before = by.rowsBetween(W.unboundedPreceding, -1)
    rest = by.rowsBetween(0, W.unboundedFollowing)
    s = s.withColumn("_level", (F.sum(F.col("source_size").cast("double")).over(W.partitionBy()) - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / F.sum("_w").over(rest))
    # the first source, in this order, that is under its cap fixes the level of all that follow
    s = s.withColumn("_fits", F.when(F.col("_level") <= F.col("_cap") / F.col("_w"), F.col("_level")))
    s = s.withColumn("_lambda", F.first("_fits", ignorenulls=True).over(by.rowsBetween(W.unboundedPreceding, 0)))
    target = F.when(F.col("_lambda").isNull(), F.col("_cap")).otherwise(F.least(F.col("_cap"), F.col("_lambda") * F.col("_w")))
    return s.select("source", "source_size", "n", target.alias("target"))


def _draw(*parts: Column) -> Column:
    return F.shiftrightunsigned(F.xxhash64(*parts), 11).cast("double") / float(1 << 53)


def _level(units: DataFrame, level: int, seed: int) -> DataFrame:
    """One level: units with ``source, chunk`` -> rows with ``bit`` 0 or 1 (decided) or null (the residual)."""
    met = units.groupBy("source", "chunk").agg(
        F.array_sort(F.collect_list(F.struct(F.xxhash64("doc_id", F.lit(seed + level)).alias("h"), "doc_id", "size", "many", "whole", "mass", _draw("doc_id", "source", F.lit(seed), F.lit(level)).alias("u")))).alias("met")
    )
    fields = ("doc_id", "size", "many", "whole", "mass")
    unit = "struct<doc_id:%s,size:bigint,many:bigint,whole:int,mass:double>" % dict(units.dtypes)["doc_id"]
    done = f"array<{unit[:-1]},bit:int>>"
    plain = lambda x: F.struct(*[x[f].alias(f) for f in fields])
    sized = lambda x: (x["size"] * x["many"]).cast("double")
    decided = lambda x, bit: F.struct(*[x[f].alias(f) for f in fields], F.lit(bit).cast("int").alias("bit"))
    left = lambda x, mass: F.struct(*[(mass if f == "mass" else x[f]).alias(f) for f in fields])

    def meet(state, j):
        i, out = state["cur"], state["out"]
        room_i, room_j = sized(i) - i["mass"], sized(j) - j["mass"]
        up, down = F.least(room_i, j["mass"]), F.least(i["mass"], room_j)  # i gains, i loses
        gains = j["u"] * (up + down) < down
        state_of = lambda cur, gone, bit: F.struct(cur.alias("cur"), F.concat(out, F.array(decided(gone, bit))).alias("out"))
        total = i["mass"] + j["mass"]
        return (
            F.when(i.isNull(), F.struct(plain(j).alias("cur"), out.alias("out")))
            .when(gains & (room_i <= j["mass"]), state_of(left(j, total - sized(i)), i, 1))
            .when(gains, state_of(left(i, total), j, 0))
            .when(i["mass"] <= room_j, state_of(left(j, total), i, 0))
            .otherwise(state_of(left(i, total - sized(j)), j, 1))
        )

    zero = F.struct(F.lit(None).cast(unit).alias("cur"), F.expr(f"cast(array() as {done})").alias("out"))
    folded = met.select("source", "chunk", F.aggregate("met", zero, meet).alias("s"))
    last = F.when(F.col("s.cur").isNotNull(), F.array(F.struct(*[F.col("s.cur")[f].alias(f) for f in fields], F.lit(None).cast("int").alias("bit")))).otherwise(F.expr(f"cast(array() as {done})"))
    return folded.select("source", "chunk", F.explode(F.concat("s.out", last)).alias("x")).select("source", "chunk", "x.*")


def mix(docs: DataFrame, weights=WEIGHTS, most: int = MOST_COPIES, seed: int = 17, last: str = "partial") -> DataFrame:
    """Copies of each row of ``docs`` (``doc_id, text, source``; other columns are ignored).

    Returns ``doc_id, source, size, source_size, target, copies int, part long, taken long``: taken =
    size x copies + part. ``part`` is above 0 for at most one document of each source, the residual
    at the root of the tree, which is taken as so many words of a last copy; with ``last='draw'``
    it becomes a whole copy or none by its probability. Null or blank texts have size 0 and no
    copies; a null source is a source; rows equal in doc_id, source and size get the same copies;
    an empty table gives no rows. Reruns agree: all draws hash doc_id, source, seed and level.
    """
    sizes = docs.select(F.col("doc_id"), F.col("source").cast("string").alias("source"), F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"))
    return mix_sizes(sizes, weights, most, seed, last)


def mix_sizes(sizes: DataFrame, weights=WEIGHTS, most: int = MOST_COPIES, seed: int = 17, last: str = "partial") -> DataFrame:
    """As :func:`mix`, from ``doc_id, source, size``."""
    units = materialize(sizes.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("many")), "mix-sizes")
    stats = units.groupBy("source").agg(F.sum(F.col("size") * F.col("many")).alias("source_size"), F.count_if(F.col("size") > 0).alias("n"))
    targets = materialize(source_targets(stats, weights, most), "mix-targets")
    counted = targets.agg(F.count(F.lit(1)).alias("k"), F.max("n").alias("n")).first()  # two numbers
    few = broadcast_if(targets, counted["k"], MOST_BROADCAST_SOURCES)
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    rated = units.join(few.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    rated = rated.withColumn("whole", F.floor(rate).cast("int")).withColumn("_frac", rate - F.floor(rate))
    rated = rated.withColumn("mass", F.col("_frac") * F.col("size") * F.col("many"))
    loose = (F.col("size") > 0) & (F.col("mass") > 0)
    fields = ["source", "doc_id", "size", "many", "whole", "mass"]
    done = [rated.filter(~loose).select(*fields, F.lit(0).alias("bit"))]
    chunks, rank = -(-(counted["n"] or 0) // LEAF), 0
    open_units = rated.filter(loose).select(*fields, F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.ceil(F.col("n") / LEAF)).alias("chunk"))
    while True:
        levelled = materialize(_level(open_units, rank, seed), "mix-level")
        done.append(levelled.filter("bit is not null").select(*fields, "bit"))
        open_units = levelled.filter("bit is null").select(*fields, F.floor(F.col("chunk") / FAN_IN).alias("chunk"))
        if chunks <= 1:
            break
        chunks, rank = -(-chunks // FAN_IN), rank + 1
    share = (F.col("mass") / F.col("many"))
    if last == "draw":
        drawn = F.when(_draw("doc_id", "source", F.lit(seed), F.lit(-1)) * F.col("size") < share, 1).otherwise(0)
        done.append(open_units.select(*fields, drawn.alias("bit")))
        part = F.lit(0).cast("long")
    else:
        done.append(open_units.select(*fields, F.lit(None).cast("int").alias("bit")))
        part = F.when(F.col("bit").isNull(), F.least(F.col("size"), F.round(share).cast("long"))).otherwise(F.lit(0).cast("long"))
    all_units = reduce(DataFrame.unionByName, done)
    copies = F.when(F.col("size") > 0, F.col("whole") + F.coalesce(F.col("bit"), F.lit(0))).otherwise(0)
    out = all_units.select("doc_id", "source", "size", "many", copies.cast("int").alias("copies"), part.alias("part"))
    out = out.join(few.select(F.col("source").alias("_s"), "source_size", "target"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    out = out.withColumn("many", F.explode(F.sequence(F.lit(1).cast("long"), F.col("many"))))
    return out.select("doc_id", "source", "size", "source_size", F.col("target").cast("double").alias("target"), "copies", "part", (F.col("size") * F.col("copies") + F.col("part")).alias("taken"))


def mixed(docs: DataFrame, weights=WEIGHTS, most: int = MOST_COPIES, seed: int = 17) -> DataFrame:
    """The rows of ``docs``, all columns, each as often as its whole copies say; rows without a copy are left out. Columns may have any names: they are carried by their place."""
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    taken = mix(docs, weights, most, seed, last="draw").filter("copies > 0")
    taken = taken.select("doc_id", "source", "size", "copies").distinct()
    names = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    given = docs.select(*[F.col(c).alias(n) for c, n in names.items()], size.alias("n"))
    met = given.join(taken, F.col(names["doc_id"]).eqNullSafe(F.col("doc_id")) & F.col(names["source"]).cast("string").eqNullSafe(F.col("source")) & (F.col("n") == F.col("size")))
    return met.select(*[F.col(n) for n in names.values()], F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("copy")).select(*[F.col(n).alias(c) for c, n in names.items()])
