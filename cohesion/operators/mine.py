"""The search for frequent dense label patterns over all units, in a few distributed steps.

A step is one exchange that brings a unit (``cohesion.operators.units``) and its live instances into
one task, one Arrow pass that grows them several levels (``cohesion.operators.kernel``), and one
two-step count of supports, whose sums are observed while it is written. A unit's graph is moved once per step, beside its instances and not with each of them, and
a unit with many instances is dealt to several tasks. How many levels a step takes follows from its
sets: each row stops when it has made its budget, and the step counts up to the first level at which a
row of a frequent pattern stopped. Steps are written to the shared folder, so a lost executor costs one
step at most, and nothing but counts reaches the driver.

Pruning rules (each a switch; any mix gives the same answer):

``diameter``              candidates within two steps of each member;
``combination``           the middle vertex of the two steps must still be usable;
``vertex_connectivity``   a candidate must be able to reach the density, repeated to a fixpoint;
``failed_vertex``         no growth where a critical member has no candidate neighbour;
``subgraph_connectivity`` no growth where a member cannot reach the density any more.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from cohesion.functions.density import density, least_support, pattern_text
from cohesion.operators.closure import CLOSURES
from cohesion.operators.kernel import CUTS, FULL, PREDECESSOR, STATE, UNPRUNED, Rules, candidates, grow, patterns_to
from cohesion.operators.prepare import GraphDatabase, reduce_vertices
from cohesion.operators.units import ROOTS, root_units
from cohesion.plans.lineage import cut, stored

__all__ = ["FULL", "PREDECESSOR", "UNPRUNED", "Mined", "Rules", "candidates", "mine_closed", "mine_frequent", "search", "supports", "text"]

#: Sets that a step is meant to make in all, instances of a unit beyond which it is dealt out, most levels a step.
STEP_SETS, SPLIT, DEPTH = 4_000_000, 50_000, 12
LEVEL = "pattern array<string>, size long, strict_support long, rough_support long, instances long, " + ", ".join(f"{c} long" for c in CUTS)


@dataclass(frozen=True)
class Mined:
    """Patterns (``LEVEL``), all counted instances (``STATE``), the units, and counts per size."""

    lattice: DataFrame
    instances: DataFrame
    units: DataFrame
    visited: list[int]
    cuts: dict[str, int] = field(default_factory=dict)
    min_sup: int = 1
    graphs: int = 0
    steps: int = 0

    @property
    def frequent(self) -> DataFrame:
        return self.lattice.filter(F.col("strict_support") >= self.min_sup)


def _counted(grown: DataFrame, least: int) -> DataFrame:
    """Patterns in ``least`` graphs, their supports, sums of counters, and whether any of their sets is open."""
    sums = [F.sum(c).alias(c) for c in CUTS]
    by_graph = grown.groupBy("pattern", "graph_id").agg(F.count("*").alias("n"), F.max("strict").alias("strict"), F.max("open").alias("open"), *sums)
    counts = by_graph.groupBy("pattern").agg(F.sum(F.col("strict").cast("long")).alias("strict_support"), F.count("*").alias("rough_support"), F.sum("n").alias("instances"), F.max("open").alias("open"), *sums)
    return counts.filter(F.col("rough_support") >= least).withColumn("size", F.size("pattern").cast("long"))


def _totals(level: DataFrame, sizes: range) -> tuple[DataFrame, dict[int, dict[str, int]]]:
    """``level``, stored, and per size its patterns and sums, observed while it is written."""
    names = ("instances", *CUTS)

    def of(size: int) -> list:
        here = F.col("size") == size
        sums = [F.coalesce(F.sum(F.when(here, F.col(c))), F.lit(0)).alias(f"{c}_{size}") for c in names]
        return [F.count(F.when(here, 1)).alias(f"patterns_{size}"), F.count(F.when(here & F.col("open"), 1)).alias(f"open_{size}"), *sums]

    seen = Observation()
    kept = stored(level.observe(seen, *(c for size in sizes for c in of(size))))
    out = {size: {c: seen.get[f"{c}_{size}"] for c in ("patterns", "open", *names)} for size in sizes}
    return kept, {size: r for size, r in out.items() if r["patterns"]}


def _dealt(units: DataFrame, live: DataFrame, heaviest: int) -> DataFrame:
    """Units and instances in one table; a unit of many instances once per share of them."""
    rows = live.select("graph_id", "part", F.lit(1).alias("kind"), F.lit(0).alias("salt"), "pattern", "members", "valid")
    held = units.join(live.select("graph_id", "part").distinct(), ["graph_id", "part"], "left_semi").withColumn("shares", F.lit(1))
    if heaviest > SPLIT:
        shares = cut(live.groupBy("graph_id", "part").agg(F.ceil(F.count("*") / SPLIT).cast("int").alias("shares")))
        rows = rows.join(shares, ["graph_id", "part"]).withColumn("salt", F.pmod(F.xxhash64("members"), F.col("shares")).cast("int")).drop("shares")
        held = held.drop("shares").join(shares, ["graph_id", "part"])
    held = held.select("graph_id", "part", F.lit(0).alias("kind"), F.explode(F.sequence(F.lit(0), F.col("shares") - 1)).alias("salt"), "cells", "links")
    return held.unionByName(rows, allowMissingColumns=True)


def search(db: GraphDatabase, min_sup: int | str, gamma: str | float = "0.5", rules: Rules = FULL, max_size: int | None = None, roots: int = ROOTS) -> Mined:
    """All patterns whose instances lie in ``min_sup`` graphs, with strict and rough supports."""
    g, graphs = density(gamma), db.graphs
    least = least_support(min_sup, graphs)
    units = stored(root_units(reduce_vertices(db, least), rules.diameter, roots))
    spark = units.sparkSession
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    lattice, instances = spark.createDataFrame([], LEVEL), spark.createDataFrame([], STATE)
    visited, cuts, done, steps, live, count, heaviest = [], dict.fromkeys(CUTS, 0), 0, 0, None, 0, 0
    while max_size is None or done < max_size:
        if live is None:
            rows = units.withColumns({"kind": F.lit(0), "salt": F.lit(0), "pattern": F.lit(None).cast("array<string>"), "members": F.lit(None).cast("binary"), "valid": F.lit(None).cast("binary")})
            count = graphs
        else:
            rows = _dealt(units, live, heaviest)
        if not count:
            break
        depth = min(DEPTH, max_size - done) if max_size else DEPTH
        together = rows.repartition(tasks, "graph_id", "part", "salt").sortWithinPartitions("graph_id", "part", "salt", "kind")
        grown = stored(together.mapInArrow(grow(g, rules, live is None, depth, max(1, STEP_SETS // count)), STATE))
        level, totals = _totals(_counted(grown, least), range(done + 1, done + depth + 1))
        if not totals:
            break
        steps += 1
        last = min((size for size, r in totals.items() if r["open"]), default=max(totals))
        for size, r in totals.items():
            if size <= last:
                visited.append(r["instances"])
                for c in CUTS:
                    cuts[c] += r[c]
        patterns = level.filter(F.col("size") <= last)
        lattice = lattice.unionByName(patterns.select(*lattice.columns))
        alive = grown.filter(F.size("pattern") <= last).join(patterns.select("pattern"), "pattern", "left_semi").select(*instances.columns)
        instances = instances.unionByName(alive)
        if not any(r["open"] for r in totals.values()) or last == max_size:
            break
        live = stored(alive.filter((F.size("pattern") == last) & (F.octet_length("valid") > 0)).select("graph_id", "part", "pattern", "members", "valid"))
        by_unit = live.groupBy("graph_id", "part").count()
        count, heaviest = by_unit.agg(F.coalesce(F.sum("count"), F.lit(0)), F.coalesce(F.max("count"), F.lit(0))).first()
        done = last
    return Mined(lattice, instances, units, visited, cuts, least, graphs, steps)


def supports(db: GraphDatabase, min_sup: int | str, gamma: str | float, rules: Rules, max_size: int) -> DataFrame:
    """pattern, size, strict_support: the frequent patterns of a bounded search, in one pass that moves no vertex set.

    Nothing is dropped between levels but by ``rules``, so it is for bounds of a few vertices.
    """
    g, least = density(gamma), least_support(min_sup, db.graphs)
    units = root_units(reduce_vertices(db, least), rules.diameter).select("graph_id", "cells", "links")
    tasks = int(units.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = units.repartition(tasks).mapInArrow(patterns_to(max_size, g, rules), "graph_id long, pattern array<string>").distinct()
    counted = rows.groupBy("pattern").agg(F.count("*").alias("strict_support")).filter(F.col("strict_support") >= least)
    return counted.select("pattern", F.size("pattern").cast("long").alias("size"), "strict_support")


def mine_frequent(db: GraphDatabase, min_sup: int | str, gamma: str | float = "0.5", rules: Rules = FULL, max_size: int | None = None) -> DataFrame:
    """Frequent patterns before closure."""
    return search(db, min_sup, gamma, rules, max_size).frequent


def mine_closed(db: GraphDatabase, min_sup: int | str, gamma: str | float = "0.5", rules: Rules = FULL, closure: str = "ordered", min_size: int = 1, max_size: int | None = None) -> DataFrame:
    """Frequent closed patterns; ``min_size`` filters after closure, ``max_size`` bounds the search before it."""
    closed = CLOSURES[closure](mine_frequent(db, min_sup, gamma, rules, max_size))
    return closed.filter(F.col("size") >= min_size)


def text(patterns: DataFrame) -> DataFrame:
    """Patterns with their labels joined by ``|``, as the queries print them."""
    return patterns.select(pattern_text("pattern").alias("pattern"), F.size("pattern").cast("long").alias("size"), "strict_support")
