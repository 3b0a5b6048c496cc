"""Adding sketches along trees, and trees for graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SketchSpec
from . import sketch as S


def aggregate_tree(sketches: DataFrame, tree: DataFrame, spec: SketchSpec) -> DataFrame:
    """(node, depth, grp, counters, mass, updates): what every node of ``tree(node, parent, depth)`` has
    after its children's sketches reached it, level by level from the deepest.

    A node's own sketch enters at its depth. Each level is written to the shared folder before the next one
    reads it, so the work grows with the depth and not with its square; the depth is all that is collected.
    """
    from ..sources.storage import materialise

    depth = tree.agg(F.max("depth").alias("d")).first()["d"]
    if depth is None:
        return sketches.limit(0).withColumn("depth", F.lit(0))
    placed = materialise(sketches.join(tree.select("node", "depth"), "node"), "tree-sketches")
    tree = materialise(tree.select("node", "parent", "depth"), "tree")
    levels, arriving = [], None
    for d in range(depth, -1, -1):
        own = placed.where(F.col("depth") == d).select("node", "grp", "counters", "mass", "updates")
        here = own if arriving is None else own.unionByName(arriving)
        here = S.sum_wide(here, spec, by=("node",)) if spec.counters <= S.WIDE else S.sum_sketches(here, by=("node",))
        here = materialise(here, "tree-level")
        levels.append(here.withColumn("depth", F.lit(d)))
        if d:
            up = tree.where(F.col("depth") == d).select("node", "parent")
            arriving = here.join(up, "node").drop("node").withColumnRenamed("parent", "node").select("node", "grp", "counters", "mass", "updates")
    out = levels[0]
    for x in levels[1:]:
        out = out.unionByName(x)
    return out


def aggregate_rollup(updates: DataFrame, spec: SketchSpec, dims: list[str]) -> DataFrame:
    """Sketches at every level of a hierarchy in one job: (dims..., level, grp, counters, mass, updates).

    ``level`` is the number of dimensions that are summed over, 0 the finest.
    """
    from ..functions import hashing

    df = hashing.with_group(S.keyed(updates, spec), S.KEY, spec)
    df, signs = hashing.with_signs(df, S.KEY, spec)
    # sketches of the finest cells first, so that the expansion to levels copies cells, not updates
    fine = df.groupBy(*dims, "grp").agg(*[F.sum(s * F.col("cnt")).alias(f"c{i}") for i, s in enumerate(signs)], F.sum("cnt").alias("mass"), F.count("*").alias("updates"))
    sets = [[*dims[:k], "grp"] for k in range(len(dims), -1, -1)]
    sums = [F.sum(f"c{i}").alias(f"c{i}") for i in range(len(signs))]
    level = sum((F.grouping(d).cast("int") for d in dims), F.lit(0))
    wide = fine.groupingSets(sets, *dims, "grp").agg(level.alias("level"), *sums, F.sum("mass").alias("mass"), F.sum("updates").alias("updates"))
    return wide.select(*dims, "level", "grp", F.array(*[f"c{i}" for i in range(len(signs))]).alias("counters"), "mass", "updates")


def spanning_tree(edges: DataFrame, root: int, max_depth: int = 10_000) -> DataFrame:
    """(node, parent, depth) by breadth-first search over undirected ``edges(src, dst)``.

    The smallest parent wins, so the tree does not depend on order. A graph deeper than ``max_depth`` is
    refused, not cut. Each level is written to the shared
    checkpoint folder, which ends its lineage; only a count comes to the driver.
    """
    from ..sources.storage import materialise

    both = edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src <> dst").distinct()
    both = materialise(both, "edges")
    spark = edges.sparkSession
    seen = spark.createDataFrame([(root, None, 0)], "node long, parent long, depth int")
    frontier = seen
    for depth in range(1, max_depth + 1):
        reached = both.join(frontier.select(F.col("node").alias("src")), "src").groupBy(F.col("dst").alias("node")).agg(F.min("src").alias("parent"))
        frontier = materialise(reached.join(seen.select("node"), "node", "left_anti").withColumn("depth", F.lit(depth)), "frontier")
        if not frontier.limit(1).count():
            break
        seen = materialise(seen.unionByName(frontier), "tree")
    else:
        raise ValueError(f"the graph is deeper than {max_depth} levels")
    return seen


def salted_sum(sketches: DataFrame, spec: SketchSpec, salts: int = 8) -> DataFrame:
    """A middle level of the network: sums by (group, salt), then by group."""
    part = S.sum_wide(sketches.withColumn("salt", F.pmod("node", F.lit(salts))), spec, by=("salt",))
    return S.sum_wide(part, spec)
