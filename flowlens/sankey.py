"""Sankey layouts: vertices by level, heights by volume, stacked within a level; links as wide as a property."""

from __future__ import annotations

import html
import json

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens.critical import distances, weighted
from flowlens.graph import vertices

COLORS = {"task": "red", "data": "blue", "spine": "purple", "branch": "green", "join": "gold"}
#: A drawing holds so many links at most: the widest.
MAX_LINKS = 2_000


def layout(e: DataFrame, spine: DataFrame | None = None, min_branch: int = 3, min_join: int = 2) -> tuple[DataFrame, DataFrame]:
    """Nodes (id, layer, y, h, color) and links (src, dst, width, color). A node is as high as the larger of its in- and out-volume."""
    v = vertices(e)
    lev = distances(weighted(e)).select(F.col("vertex").alias("id"), F.col("level").alias("layer"))
    h = F.greatest("in_vol", "out_vol")
    on = spine.select(F.col("vertex").alias("id"), F.lit(True).alias("_on")) if spine is not None else None
    n = v.join(lev, "id")
    n = n.join(F.broadcast(on), "id", "left") if on is not None else n.withColumn("_on", F.lit(None).cast("boolean"))
    color = (
        F.when(F.col("_on"), COLORS["spine"]).when((F.col("kind") == "data") & (F.col("out_deg") >= min_branch), COLORS["branch"]).when((F.col("kind") == "task") & (F.col("in_deg") >= min_join), COLORS["join"])
        .otherwise(F.when(F.col("kind") == "task", COLORS["task"]).otherwise(COLORS["data"]))
    )
    w = W.partitionBy("layer").orderBy(h.desc(), "id").rowsBetween(W.unboundedPreceding, -1)
    nodes = n.select("id", "layer", F.coalesce(F.sum(h).over(w), F.lit(0)).cast("bigint").alias("y"), h.alias("h"), color.alias("color"))
    links = e.select("src", "dst", F.col("volume").alias("width"), F.when(F.col("role") == "consumer", COLORS["data"]).otherwise(COLORS["task"]).alias("color"))
    return nodes, links


def caterpillar(cat: DataFrame) -> DataFrame:
    """A simplified drawing: the spine on a line, legs above or below their vertex."""
    w = W.partitionBy("cat_id", "pos", "role").orderBy("vertex")
    side = F.when(F.col("role") == "spine", 0).otherwise(F.when(F.col("role") == "leg", F.row_number().over(w)).otherwise(-F.row_number().over(w)))
    return cat.select("cat_id", "vertex", "role", F.col("pos").alias("x"), side.cast("int").alias("y"))


def to_json(nodes: DataFrame, links: DataFrame, max_links: int = MAX_LINKS) -> str:
    """The ``max_links`` widest links and their nodes: a drawing, so bounded."""
    top = links.orderBy(F.col("width").desc(), "src", "dst").limit(max_links).collect()
    used = {x for r in top for x in (r["src"], r["dst"])}
    ids = nodes.sparkSession.createDataFrame([(u,) for u in used], "id string") if used else None
    got = nodes.join(F.broadcast(ids), "id", "left_semi").orderBy("layer", "y").collect() if used else []
    return json.dumps({"nodes": [r.asDict() for r in got], "links": [r.asDict() for r in top]})


def to_svg(nodes: DataFrame, links: DataFrame, width: int = 960, height: int = 540, max_links: int = MAX_LINKS) -> str:
    data = json.loads(to_json(nodes, links, max_links))
    layers = max((n["layer"] for n in data["nodes"]), default=0) + 1
    tall = max((n["y"] + n["h"] for n in data["nodes"]), default=1) or 1
    at, out = {}, [f'<svg xmlns="http://www.w3.org/2000/svg" width="{width}" height="{height}">']
    for n in data["nodes"]:
        x, y, h = n["layer"] * width / layers, n["y"] * height / tall, max(1.0, n["h"] * height / tall)
        at[n["id"]] = (x, y + h / 2)
        out.append(f'<rect x="{x:.1f}" y="{y:.1f}" width="8" height="{h:.1f}" fill="{n["color"]}"><title>{html.escape(n["id"])}</title></rect>')
    for k in data["links"]:
        (a, b), (c, d) = at[k["src"]], at[k["dst"]]
        m = (a + c) / 2
        out.append(f'<path d="M{a + 8:.1f},{b:.1f} C{m:.1f},{b:.1f} {m:.1f},{d:.1f} {c:.1f},{d:.1f}" fill="none" stroke="{k["color"]}" stroke-opacity="0.4" stroke-width="{max(0.5, k["width"] * height / tall):.1f}"/>')
    return "\n".join([*out, "</svg>"])


def to_html(nodes: DataFrame, links: DataFrame, title: str = "flow") -> str:
    return f"<!doctype html><title>{html.escape(title)}</title><body>{to_svg(nodes, links)}</body>"
