"""Caterpillar trees: a critical path with the vertices around it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def build(e: DataFrame, spine: DataFrame, mode: str = "extended", dist2: str = "inputs", leg_role: str = "producer", tree: bool = True) -> DataFrame:
    """Members (cat_id, vertex, role, attach, pos, volume) of the caterpillar of each path in ``spine``.

    `plain` adds all vertices next to the spine. `extended` also adds data next to tasks that are legs of data on the spine:
    by default the inputs of legs that produce it; ``dist2`` may be `outputs` or `both`, ``leg_role`` `any`. A vertex attaches by its
    heaviest edge, then the lowest spine position, then the smallest name; ``tree=False`` keeps every attachment. Spines of many
    paths may be large, so joins with them are left to the optimizer.
    """
    sp = spine.select(F.col("path_id").alias("cat_id"), "vertex", "pos")
    own = sp.select("cat_id", "vertex", F.lit("spine").alias("role"), F.lag("vertex").over(W.partitionBy("cat_id").orderBy("pos")).alias("attach"), "pos", F.lit(0).cast("bigint").alias("volume"), F.lit(True).alias("producing"))
    b = sp.select(*sp.columns)
    into = e.join(b, e["dst"] == b["vertex"]).select("cat_id", F.col("src").alias("v"), F.col("vertex").alias("attach"), "pos", "volume", F.lit(True).alias("producing"))
    outof = e.join(b, e["src"] == b["vertex"]).select("cat_id", F.col("dst").alias("v"), F.col("vertex").alias("attach"), "pos", "volume", F.lit(False).alias("producing"))

    def pick(df: DataFrame, role: str) -> DataFrame:
        if tree:
            w = W.partitionBy("cat_id", "v").orderBy(F.col("volume").desc(), "pos", "attach", F.col("producing").desc())
            df = df.withColumn("_k", F.row_number().over(w)).filter("_k = 1").drop("_k")
        return df.select("cat_id", F.col("v").alias("vertex"), F.lit(role).alias("role"), "attach", "pos", "volume", "producing")

    known = sp.select("cat_id", F.col("vertex").alias("v"))
    legs = pick(into.union(outof).join(known, ["cat_id", "v"], "left_anti"), "leg")
    out = own.union(legs)
    if mode == "extended":
        on_data = legs.filter(F.col("vertex").startswith("T:") & F.col("attach").startswith("D:"))
        if leg_role == "producer":
            on_data = on_data.filter("producing")
        on_data = on_data.select("cat_id", F.col("vertex").alias("leg"), "pos")
        parts = []
        if dist2 in ("inputs", "both"):
            parts.append(e.join(on_data, e["dst"] == on_data["leg"]).select("cat_id", F.col("src").alias("v"), F.col("leg").alias("attach"), "pos", "volume", F.lit(True).alias("producing")))
        if dist2 in ("outputs", "both"):
            parts.append(e.join(on_data, e["src"] == on_data["leg"]).select("cat_id", F.col("dst").alias("v"), F.col("leg").alias("attach"), "pos", "volume", F.lit(False).alias("producing")))
        far = parts[0] if len(parts) == 1 else parts[0].union(parts[1])
        far = far.join(out.select("cat_id", F.col("vertex").alias("v")).distinct(), ["cat_id", "v"], "left_anti")
        out = out.union(pick(far, "leg2"))
    return out.drop("producing")


def counts(cat: DataFrame, vertices: DataFrame, min_branch: int = 3, min_join: int = 2) -> DataFrame:
    """Per caterpillar: members by role, and branches (data read by many tasks) and joins (tasks with several inputs) on its spine."""
    j = cat.join(vertices, cat["vertex"] == vertices["id"])
    on = F.col("role") == "spine"
    return j.groupBy("cat_id").agg(
        F.count_if(on).alias("n_spine"), F.count_if(F.col("role") == "leg").alias("n_legs"), F.count_if(F.col("role") == "leg2").alias("n_leg2"),
        F.count_if(on & (F.col("kind") == "data") & (F.col("out_deg") >= min_branch)).alias("n_branches"), F.count_if(on & (F.col("kind") == "task") & (F.col("in_deg") >= min_join)).alias("n_joins"),
    )


def fragments(cat: DataFrame, size: int) -> DataFrame:
    """Members cut into fragments of ``size`` consecutive spine vertices, legs with the vertex that they hang on."""
    return cat.groupBy("cat_id", F.floor(F.col("pos") / size).cast("int").alias("fragment")).agg(F.count(F.lit(1)).alias("n_members"), F.count_if(F.col("role") == "spine").alias("n_spine"), F.sum("volume").cast("bigint").alias("volume"))


def separability(cat: DataFrame, e: DataFrame) -> DataFrame:
    """Vertices that several caterpillars share, and edges between members of different ones."""
    owners = cat.groupBy("vertex").agg(F.count_distinct("cat_id").alias("n"), F.min("cat_id").alias("c"))
    shared = owners.agg(F.count(F.lit(1)).alias("n_vertices"), F.count_if(F.col("n") > 1).alias("n_shared"))
    a, b = owners.select(F.col("vertex").alias("src"), F.col("c").alias("ca")), owners.select(F.col("vertex").alias("dst"), F.col("c").alias("cb"))
    cross = e.join(a, "src").join(b, "dst").agg(F.count_if(F.col("ca") != F.col("cb")).alias("n_cross"), F.count(F.lit(1)).alias("n_edges"))
    return shared.crossJoin(cross)
