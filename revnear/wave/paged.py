"""Wedges and arcs over page directories: only pages that can matter to a site are read.

The directory is descended level by level, all sites together, by equality joins on the parent page. A beam of the
nearest pages of each sector gives first bounds without a pass over the facilities; the exact bounds, the significant
lists and the candidates come from the pages that those bounds can't exclude. A sector without enough facilities has no
bound, so its pages are all read, but only those of that sector.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from revnear.geom import lattice as G
from revnear.plans.shared import materialise
from revnear.wave import engine as W

#: Pages of a sector that a level of the beam keeps at least.
BEAM = 2
PER_PAGE = 16  # facilities of a page that are counted on for k

Index = tuple[DataFrame, DataFrame]


def sides() -> tuple[Column, Column, Column, Column]:
    return F.col("xmin") - F.col("qx"), F.col("ymin") - F.col("qy"), F.col("xmax") - F.col("qx"), F.col("ymax") - F.col("qy")


def nearest2() -> Column:
    x0, y0, x1, y1 = sides()
    dx, dy = F.greatest(x0, -x1, F.lit(0)), F.greatest(y0, -y1, F.lit(0))
    return dx * dx + dy * dy


def most(wx: float, wy: float) -> Column:
    """Largest value of wx * x + wy * y over the page's box."""
    x0, y0, x1, y1 = sides()
    return F.lit(wx) * (x1 if wx >= 0 else x0) + F.lit(wy) * (y1 if wy >= 0 else y0)


def meets_sector(s: int, t: int) -> Column:
    """False only for boxes wholly beside the sector: each border line alone must leave something on the sector's side."""
    (ax, ay), (bx, by) = G.directions(t)[s : s + 2]
    return (most(-ay, ax) >= -1e-3) & (most(by, -bx) >= -1e-3)


def faces_sector(s: int, t: int) -> Column:
    """False only for boxes whose facilities prune nothing in the sector, being more than 90 degrees off."""
    (ax, ay), (bx, by) = G.directions(t)[s : s + 2]
    return (most(ax, ay) >= -1e-3) | (most(bx, by) >= -1e-3)


def descend(pages: DataFrame, reach: DataFrame, keep) -> DataFrame:
    """qid and page_id of the leaves whose ancestors all pass keep (pairs -> pairs); reach: a row for each site."""
    top = pages.agg(F.max("level")).first()[0]
    if top is None:
        return pages.join(F.broadcast(reach)).select("qid", "page_id")
    hit = None
    for level in range(top, -1, -1):
        here = pages.where(F.col("level") == level)
        if hit is None:
            pair = here.join(F.broadcast(reach))  # the root page
        else:
            pair = here.join(hit.withColumnRenamed("page_id", "parent_id"), "parent_id").join(F.broadcast(reach), "qid")
        hit = materialise(keep(pair).select("qid", "page_id"), "page-hits")
    return hit


def rows_of(index: Index, hit: DataFrame) -> DataFrame:
    return index[1].join(hit, "page_id").select("qid", "id", "x", "y")


def around(rows: DataFrame, sites: DataFrame) -> DataFrame:
    gx, gy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    pair = rows.join(F.broadcast(sites.select("qid", "qx", "qy")), "qid")
    return pair.select("qid", "id", gx.alias("gx"), gy.alias("gy"), (gx * gx + gy * gy).alias("n2")).where("n2 > 0")


def beam(facilities: Index, sites: DataFrame, k: int, t: int) -> DataFrame:
    """Facilities of the nearest pages in each sector of each site."""
    width = BEAM + -(-k // PER_PAGE)

    def keep(pair):
        on = F.filter(F.array(*[F.when(meets_sector(s, t), F.lit(s)) for s in range(t)]), lambda s: s.isNotNull())
        each = pair.select("qid", "page_id", nearest2().alias("near2"), F.explode(on).alias("sector"))
        rank = F.row_number().over(Window.partitionBy("qid", "sector").orderBy("near2", "page_id"))
        return each.withColumn("rank", rank).where(F.col("rank") <= width).select("qid", "page_id").distinct()

    return around(rows_of(facilities, descend(facilities[0], sites.select("qid", "qx", "qy"), keep)), sites)


def any_sector(t: int, factor: float, test) -> Column:
    """Whether some sector that the box passes the test for has a bound, times factor, beyond the box's nearest point."""
    out = F.lit(False)
    for s in range(t):
        r = F.get("bounds", F.lit(s)) * (factor * W.SLACK)
        out = out | ((nearest2() <= r * r) & test(s, t))
    return out


def by_pages(users: Index, facilities: Index, sites: DataFrame, k: int, t: int = 12) -> DataFrame:
    """qid, uid, d2, closer, as by_arcs, over indexes (pages, page_rows) of users and facilities."""
    first = W.k_smallest(W.upper_rows(beam(facilities, sites, k, t), t), "upper", k, t)
    reach = materialise(W.with_all_sites(first, sites, t), "reach")
    hit = descend(facilities[0], reach, lambda pair: pair.where(any_sector(t, 2.0, faces_sector)))
    near = materialise(around(rows_of(facilities, hit), sites), "near")
    bounds = materialise(W.with_all_sites(W.k_smallest(W.upper_rows(near, t), "upper", k, t), sites, t), "bounds")
    hit = descend(users[0], bounds, lambda pair: pair.where(any_sector(t, 1.0, meets_sector)))
    pair = rows_of(users, hit).withColumnRenamed("id", "uid").join(F.broadcast(bounds.withColumn("far", F.array_max("bounds"))), "qid")
    return W.by_lists(W.inside(pair, t), near, bounds, t)


def page_share(users: Index, facilities: Index, sites: DataFrame, k: int, t: int = 12) -> DataFrame:
    """qid, leaves of users met by the site's bounds, and all leaves: what pruning saves."""
    first = W.k_smallest(W.upper_rows(beam(facilities, sites, k, t), t), "upper", k, t)
    reach = materialise(W.with_all_sites(first, sites, t), "reach")
    hit = descend(users[0], reach, lambda pair: pair.where(any_sector(t, 1.0, meets_sector)))
    every = users[0].where("level = 0").agg(F.count("*").alias("leaves"))
    met = sites.select("qid").join(hit.groupBy("qid").agg(F.count("*").alias("met")), "qid", "left")
    return met.join(F.broadcast(every)).select("qid", F.coalesce("met", F.lit(0)).alias("met"), "leaves")
