"""Graph partitioners: vertex cuts by neighbour expansion, random and degree-aware hashing; an edge cut by label propagation."""

from __future__ import annotations

from typing import Protocol

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import staged


class EdgePartitioner(Protocol):
    def __call__(self, edges: DataFrame, slots: int, seed: int = 0) -> DataFrame: ...


def _uniform(column: str):
    """A hash column as a number in [0, 1)."""
    return F.pmod(F.xxhash64(column), F.lit(1 << 30)) / float(1 << 30)


def _weighted(edges: DataFrame) -> DataFrame:
    return edges if "weight" in edges.columns else edges.withColumn("weight", F.lit(1).cast("long"))


def random_vertex_cut(edges: DataFrame, slots: int, seed: int = 0) -> DataFrame:
    return edges.withColumn("part", F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(slots)).cast("int"))


def degree_hash_cut(edges: DataFrame, slots: int, seed: int = 0) -> DataFrame:
    """Each edge goes where the hash of its endpoint of lower degree sends it."""
    ends = edges.select(F.col("src").alias("v")).union(edges.select("dst"))
    degree = ends.groupBy("v").agg(F.count("*").alias("d"))
    x = edges.join(degree.toDF("src", "ds"), "src").join(degree.toDF("dst", "dd"), "dst")
    end = F.when(F.col("ds") <= F.col("dd"), F.col("src")).otherwise(F.col("dst"))
    return x.withColumn("part", F.pmod(F.xxhash64(end, F.lit(seed)), F.lit(slots)).cast("int")).select(*edges.columns, "part")


def neighbour_expansion(edges: DataFrame, slots: int, seed: int = 0, epsilon: float = 0.05, lam: float = 0.5, max_rounds: int = 30) -> DataFrame:
    """Edges with part: all slots grow at once from hashed start edges along their boundary, up to (1 + epsilon) of a fair share.

    A round: each open slot takes about the lam share of its boundary vertices with the fewest free edges and claims
    their free edges; rival claims go to the lighter slot, then to the lower; claims above a slot's room wait, by hash. Slots
    without boundary start at hashed free edges, several at once, as natural components are many. What is free after the last round goes by degree hash.
    """
    spark = edges.sparkSession
    free = staged(_weighted(edges).withColumn("_e", F.xxhash64("src", "dst", F.lit(seed))), "free")
    total = free.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0]
    cap, loads = (1 + epsilon) * total / slots, dict.fromkeys(range(slots), 0)
    done, inside = None, spark.createDataFrame([], "v long, part int")
    for turn in range(max_rounds):
        open_slots = [s for s in range(slots) if loads[s] < cap]
        if free.isEmpty() or not open_slots:
            break
        light = spark.createDataFrame([(s, int(loads[s])) for s in open_slots], "part int, load long")
        degree = free.select(F.col("src").alias("v")).union(free.select("dst")).groupBy("v").agg(F.count("*").alias("d"))
        edge_of = inside.join(degree, "v").join(F.broadcast(light), "part")
        reach = edge_of.groupBy("part").agg(F.percentile_approx("d", lam, 1000).alias("most"))  # a row for each slot
        taken = staged(edge_of.join(F.broadcast(reach), "part").where("d <= most").select("v", "part", "load"), "taken")
        have = {r.part for r in taken.select("part").distinct().collect()}  # at most a row for each slot
        idle = [s for s in open_slots if s not in have]
        if idle:
            # a fiftieth of the free edges, by hash, dealt to the slots without boundary: all at once where only few are left
            dealt = F.element_at(F.array(*[F.lit(i) for i in idle]), (F.pmod(F.xxhash64("_e", F.lit(-turn - 1)), F.lit(len(idle))) + 1).cast("int"))
            few = free.limit(200 * slots).count() < 200 * slots
            fresh = free.where(F.lit(few) | (F.pmod(F.xxhash64("_e", F.lit(turn)), F.lit(50)) == 0)).select(F.col("src").alias("v"), dealt.alias("part")).dropDuplicates(["v"]).join(F.broadcast(light), "part").select("v", "part", "load")
            taken = taken.union(fresh)
        claims = free.join(taken.withColumnRenamed("v", "src"), "src").select("_e", "src", "dst", "weight", "part", "load").union(free.join(taken.withColumnRenamed("v", "dst"), "dst").select("_e", "src", "dst", "weight", "part", "load"))
        best = claims.groupBy("_e", "src", "dst", "weight").agg(F.min(F.struct("load", "part")).alias("b")).select("_e", "src", "dst", "weight", "b.part", "b.load")
        best = staged(best, "claims")
        # a slot takes the claims below a hash that leaves as much weight as it has room, its first claim in any case
        wanted = best.groupBy("part").agg(F.sum("weight").alias("wanted"), F.min("_e").alias("least"))  # a row for each slot
        won = best.join(F.broadcast(wanted), "part").where((_uniform("_e") * F.col("wanted") < F.lit(cap) - F.col("load")) | (F.col("_e") == F.col("least")))
        won = staged(won.select("src", "dst", "weight", "part"), "won")
        for r in won.groupBy("part").agg(F.sum("weight").alias("n")).collect():  # at most a row for each slot
            loads[r.part] += r.n
        done = won if done is None else done.union(won)
        free = staged(free.join(won.select("src", "dst"), ["src", "dst"], "left_anti"), "free")
        grown = inside.union(won.select("src", "part")).union(won.select("dst", "part")).distinct()
        inside = staged(grown, "inside")
    rest = degree_hash_cut(free.select("src", "dst", "weight"), slots, seed)
    parts = rest.select("src", "dst", "part") if done is None else done.select("src", "dst", "part").union(rest.select("src", "dst", "part"))
    return staged(edges.join(parts.dropDuplicates(["src", "dst"]), ["src", "dst"]).select(*edges.columns, "part"), "parts")


def label_propagation_edge_cut(edges: DataFrame, slots: int, rounds: int = 10, cap: float = 1.1, seed: int = 0) -> DataFrame:
    """(vid, part): vertices move to the part that most of their edges lead to, while its room lasts."""
    e = staged(_weighted(edges).select("src", "dst", "weight"), "edges")
    pairs = e.union(e.select("dst", "src", "weight")).toDF("v", "u", "w")
    degree = staged(pairs.groupBy("v").agg(F.sum("w").alias("d")), "degree")
    room = cap * degree.agg(F.coalesce(F.sum("d"), F.lit(0))).first()[0] / slots
    label = staged(degree.select("v", F.pmod(F.xxhash64("v", F.lit(seed)), F.lit(slots)).cast("int").alias("part")), "label")
    for turn in range(rounds):
        votes = pairs.join(label.withColumnRenamed("v", "u"), "u").groupBy("v", "part").agg(F.sum("w").alias("w"))
        best = votes.groupBy("v").agg(F.max_by("part", F.struct("w", -F.col("part"))).alias("best"))
        wish = label.join(best, "v", "left").join(degree, "v").withColumn("want", F.when(F.pmod(F.xxhash64("v", F.lit(turn)), F.lit(2)) == 0, F.coalesce("best", "part")).otherwise(F.col("part")))
        wish = staged(wish, "wish")
        # those that stay keep their room; of those that come, a share by hash that fits what is left
        stays = F.sum(F.when(F.col("want") == F.col("part"), F.col("d")).otherwise(0))
        loads = wish.groupBy("want").agg(stays.alias("kept"), F.greatest(F.sum("d") - stays, F.lit(1)).alias("coming"))  # a row for each part
        fits = (F.col("want") == F.col("part")) | (_uniform("v") * F.col("coming") < F.lit(room) - F.col("kept"))
        moved = wish.join(F.broadcast(loads), "want").select("v", F.when(fits, F.col("want")).otherwise(F.col("part")).alias("part"))
        label = staged(moved, "label")
    return label.withColumnRenamed("v", "vid")


PARTITIONERS: dict[str, EdgePartitioner] = {"expansion": neighbour_expansion, "random": random_vertex_cut, "degree": degree_hash_cut}
