"""Upkeep of a compressed graph under inserted and deleted links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..linalg.spmv import links_at
from ..model import LinkGraph, RelayGraph
from ..storage import materialize, tidy
from .engine import compress, decompress
from .weights import finish


@tidy
def apply_delta(c: RelayGraph, inserts: DataFrame, deletes: DataFrame) -> RelayGraph:
    """The compressed graph after ``deletes`` and ``inserts`` (src, dst) between known nodes.

    An inserted link stays a plain edge. A source that loses a link gets its remaining links as plain edges, so only
    such sources are expanded; relays that no source uses any more go, with what hangs on them alone.
    """
    known = c.names.select("id")
    clean = lambda df: df.select(F.col("src").cast("long"), F.col("dst").cast("long")).filter("src <> dst").distinct()
    gone = materialize(clean(deletes), "deletes")
    new = clean(inserts).join(known.selectExpr("id as src"), "src", "left_semi").join(known.selectExpr("id as dst"), "dst", "left_semi").select("src", "dst")
    hit = gone.selectExpr("src as id").distinct()
    own = links_at(c, hit, "out")
    kept = own.join(gone, ["src", "dst"], "left_anti")
    e = c.edges.select("src", "dst").join(hit.selectExpr("id as src"), "src", "left_anti")
    new = materialize(new, "inserts")
    there = links_at(c, new.selectExpr("src as id").distinct(), "out").join(gone, ["src", "dst"], "left_anti")
    e = materialize(e.unionByName(kept).unionByName(new.join(there, ["src", "dst"], "left_anti")), "delta")
    while True:  # relays without in-links go, level by level
        dead = e.filter("src < 0").select("src").distinct().join(e.selectExpr("dst as src"), "src", "left_anti")
        if not dead.limit(1).count():
            break
        e = materialize(e.join(dead, "src", "left_anti"), "delta")
    live = e.filter("src < 0").selectExpr("src as vid").distinct()
    sides = c.bicliques.join(live, "vid", "left_semi").filter("side = 's'").select("vid", "phase").distinct()
    links = e.filter("dst < 0").selectExpr("dst as vid", "'s' as side", "src as id").unionByName(e.filter("src < 0").selectExpr("src as vid", "'t' as side", "dst as id"))
    members = links.join(sides, "vid").select("vid", "phase", "side", "id")
    return finish(c.names, e, members, [*c.log, {"phase": max(x["phase"] for x in c.log), "bicliques": 0, "edges_after": e.count(), "saving": 0, "seconds": 0.0}])


def plain_share(c: RelayGraph) -> float:
    """Share of the edges that touch no relay: compact when it has grown."""
    r = c.edges.agg(F.count_if(F.expr("src >= 0 and dst >= 0")), F.count("*")).first()
    return r[0] / max(r[1], 1)


def compact(c: RelayGraph, **options) -> RelayGraph:
    """Compress anew."""
    return compress(LinkGraph.of(decompress(c), c.names), **options)
