"""Plans that answer all query sites at once.

Sites are a stated set of at most MAX_SITES rows (checked), so they are broadcast; their filters are too, if their counted
size allows it, and anything that grows with the data is joined by keys. A hash sample of the facilities gives first bounds,
and only facilities within those bounds are looked at again. No bound goes beyond the users: a sector without k facilities
that bound it ends where the rectangle of all users ends, so a site at the edge has no list of all facilities.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from revnear.geom import lattice as G
from revnear.geom.kernels import wedge_ends
from revnear.plans.shared import materialise
from revnear.replay.run import strategy
from revnear.replay.stored import Blocks, written

MAX_SITES = 10_000
#: Enlarges every floating bound, so rounding only ever keeps too much.
SLACK = 1 + 1e-9
SEED_SHARE = 16
#: Facilities that a scan meets at once at most.
SCANNED = 1 << 16
#: Pairs of user and facility, for each user and each of k, that the first grid of `kth_distance` makes at most.
CROWDED = 16
SEEDS_PER_SECTOR = 2  # times k, for the half-plane methods


#: Facilities in the lists of all sites that are broadcast at most (some 40 bytes each); more are joined by keys.
MAX_LISTED = 2_000_000


def sized(lists: DataFrame, listed: str) -> DataFrame:
    """Broadcast, if the arrays in the column `listed` hold MAX_LISTED entries at most."""
    total = lists.agg(F.coalesce(F.sum(F.size(listed)), F.lit(0))).first()[0]
    return F.broadcast(lists) if total <= MAX_LISTED else lists


def extent(rows: DataFrame) -> tuple | None:
    """(xmin, ymin, xmax, ymax), or None of no rows."""
    box = rows.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    return None if box[0] is None else tuple(box)


def farthest(world: tuple | None, t: int) -> Column:
    """For each sector of the site (qx, qy) the largest distance of a point of the rectangle of the world and the site.

    A function of the few sites only: as an expression it would be compiled for longer than it runs.
    """

    @F.pandas_udf("array<double>")
    def ends(qx: pd.Series, qy: pd.Series) -> pd.Series:
        q = np.c_[qx, qy].astype(np.float64)
        box = np.c_[q, q] if world is None else np.c_[np.minimum(q, world[:2]), np.maximum(q, world[2:])]
        box -= np.c_[q, q]
        return pd.Series(list(wedge_ends(box, t) * SLACK + 1))

    return ends(F.col("qx"), F.col("qy"))


def checked(sites: DataFrame, most: int = MAX_SITES) -> DataFrame:
    n = sites.count()
    if n > most:
        raise ValueError(f"{n} sites; split them into blocks of {most} at most")
    return F.broadcast(sites)


def shifted(rows: DataFrame, sites: DataFrame) -> DataFrame:
    """Each row with each site: qid, id, gx, gy, n2, in coordinates around the site."""
    gx, gy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    pair = rows.select("id", "x", "y").join(sites.select("qid", "qx", "qy"))  # broadcast; a stated set against all rows
    return pair.select("qid", "id", gx.alias("gx"), gy.alias("gy"), (gx * gx + gy * gy).alias("n2"))


def k_smallest(rows: DataFrame, value: str, k: int, t: int) -> DataFrame:
    """Per site the array of t bounds: the k-th smallest value in each sector, infinite where there are fewer."""
    rank = F.row_number().over(Window.partitionBy("qid", "sector").orderBy(value))
    kth = rows.withColumn("rank", rank).where(F.col("rank") <= k).groupBy("qid", "sector")
    kth = kth.agg(F.count("*").alias("n"), F.max(value).alias("bound")).where(F.col("n") >= k)
    found = kth.groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("sector", F.col("bound").cast("double")))).alias("m"))
    return found.select("qid", F.transform(F.sequence(F.lit(0), F.lit(t - 1)), lambda s: F.coalesce(F.try_element_at("m", s), F.lit(G.INFINITE))).alias("bounds"))


def with_all_sites(bounds: DataFrame, sites: DataFrame, t: int, world: tuple | None = None, capped: bool = False) -> DataFrame:
    """The bounds of each site, infinite where a sector has none; with `capped`, none beyond the rectangle of the world."""
    none = F.array(*[F.lit(G.INFINITE)] * t)
    out = sites.select("qid", "qx", "qy", "site_id").join(F.broadcast(bounds), "qid", "left").withColumn("bounds", F.coalesce("bounds", none))
    if not capped:
        return out
    out = out.withColumn("ends", farthest(world, t))
    return out.withColumn("bounds", F.zip_with("bounds", "ends", lambda a, b: F.least(a, b))).drop("ends")


def upper_rows(rows: DataFrame, t: int) -> DataFrame:
    arcs = F.array(*[G.upper_arc(F.col("gx"), F.col("gy"), s, t) for s in range(t)])
    return rows.where("n2 > 0").select("qid", F.posexplode(arcs).alias("sector", "upper")).where(F.col("upper") < G.INFINITE)


def sextant_bounds(facilities: DataFrame, sites: DataFrame, k: int) -> DataFrame:
    """qid, sector, r2: squared k-th smallest facility distance in each sector of 60 degrees that holds k."""
    rows = shifted(facilities, sites).where("n2 > 0").withColumn("sector", G.sector6(F.col("gx"), F.col("gy")))
    rank = F.row_number().over(Window.partitionBy("qid", "sector").orderBy("n2", "id"))
    kth = rows.withColumn("rank", rank).where(F.col("rank") <= k).groupBy("qid", "sector")
    return kth.agg(F.count("*").alias("n"), F.max("n2").alias("r2")).where(F.col("n") >= k).select("qid", "sector", "r2")


def arc_bounds(facilities: DataFrame, sites: DataFrame, k: int, t: int = 12, users: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(bounds per site, facilities around each site that may prune something): exact k-th smallest upper arcs, where
    users are given none beyond their rectangle.

    A facility with an upper arc below a first bound is within twice that bound, so the second pass looks no farther.
    """
    seeds = facilities.where(F.pmod(F.xxhash64("id"), F.lit(SEED_SHARE)) == 0)
    world, capped = (extent(users), True) if users is not None else (None, False)
    first = with_all_sites(k_smallest(upper_rows(shifted(seeds, sites), t), "upper", k, t), sites, t, world, capped)
    reach = materialise(first.select("qid", "qx", "qy", F.array_max("bounds").alias("far")), "reach")
    near = shifted(facilities, F.broadcast(reach)).join(F.broadcast(reach.select("qid", "far")), "qid")
    near = near.where((F.col("n2") > 0) & (F.sqrt("n2") <= 2 * F.col("far") * SLACK)).drop("far")
    near = materialise(near, "near")
    return with_all_sites(k_smallest(upper_rows(near, t), "upper", k, t), sites, t, world, capped), near


def significant(near: DataFrame, bounds: DataFrame, t: int = 12) -> DataFrame:
    """qid, sector, low, gx, gy, n2: facilities whose lower arc is within the bound of the sector."""
    own = G.sector_t(F.col("gx"), F.col("gy"), t)
    lows = F.array(*[G.lower_arc(F.col("gx"), F.col("gy"), s, own, t) for s in range(t)])
    rows = near.select("qid", "id", "gx", "gy", "n2", F.posexplode(lows).alias("sector", "low"))
    rows = rows.join(F.broadcast(bounds.select("qid", "bounds")), "qid")
    return rows.where(F.col("low") < F.get("bounds", F.col("sector")) * SLACK).drop("bounds")


def within_bounds(users: DataFrame, bounds: DataFrame, t: int, squared: bool = False) -> DataFrame:
    """Users inside the bound of their sector: qid, uid, px, py, d2, sector."""
    pair = users.select(F.col("id").alias("uid"), "x", "y").join(F.broadcast(bounds.withColumn("far", F.array_max("bounds"))))
    return inside(pair, t, squared)


def inside(pair: DataFrame, t: int, squared: bool = False) -> DataFrame:
    """The same for pairs of user and site that are already made."""
    px, py = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    pair = pair.select("qid", "uid", px.alias("px"), py.alias("py"), (px * px + py * py).alias("d2"), "bounds", "far")
    r2 = (lambda c: c) if squared else (lambda c: c * c * SLACK)
    pair = pair.where(F.col("d2") <= r2(F.col("far"))).withColumn("sector", G.sector_t(F.col("px"), F.col("py"), t))
    return pair.where(F.col("d2") <= r2(F.get("bounds", F.col("sector")))).drop("bounds", "far")


def closer_in(members: Column, px: str = "px", py: str = "py") -> Column:
    """How many of an array of facilities prune the point."""
    return F.size(F.filter(members, lambda m: 2 * (m["gx"] * F.col(px) + m["gy"] * F.col(py)) > m["n2"]))


def by_arcs(users, facilities, sites, k, t=12) -> DataFrame:
    """Wedges and arcs: candidates within the bounds, verified against the significant list of their sector."""
    bounds, near = arc_bounds(facilities, sites, k, t, users)
    bounds = materialise(bounds, "bounds")
    return by_lists(within_bounds(users, bounds, t), near, bounds, t)


def by_lists(seen: DataFrame, near: DataFrame, bounds: DataFrame, t: int = 12) -> DataFrame:
    """Candidates with the count of closer facilities from the significant list of their sector."""
    lists = significant(near, bounds, t).groupBy("qid", "sector").agg(F.array_sort(F.collect_list(F.struct("low", "gx", "gy", "n2"))).alias("list"))
    seen = seen.join(sized(materialise(lists, "lists"), "list"), ["qid", "sector"], "left")
    reached = F.filter(F.coalesce("list", F.array().cast("array<struct<low:double,gx:bigint,gy:bigint,n2:bigint>>")), lambda m: m["low"] <= F.sqrt("d2") * SLACK)
    return seen.withColumn("closer", closer_in(reached)).select("qid", "uid", "d2", "closer")


def members_of(users, facilities, sites, k, t=12) -> tuple[DataFrame, DataFrame]:
    """(bounds, qid and the array of all facilities that can prune something inside them)."""
    bounds, near = arc_bounds(facilities, sites, k, t, users)
    bounds = materialise(bounds, "bounds")
    rows = significant(near, bounds, t).select("qid", "gx", "gy", "n2", "id").distinct()
    sets = rows.groupBy("qid").agg(F.array_sort(F.collect_list(F.struct("n2", "gx", "gy", "id"))).alias("members"))
    return bounds, materialise(sets, "members")


def by_zone(users, facilities, sites, k) -> DataFrame:
    """Exact zone: built from the members, its outer circle and edge drop users; the integer count settles the rest."""
    bounds, sets = members_of(users, facilities, sites, k)
    kept = by_kernel(users, facilities, sites, sets, k, "exact_zone")
    seen = kept.join(sized(sets, "members"), "qid", "left")
    none = F.array().cast("array<struct<n2:bigint,gx:bigint,gy:bigint,id:bigint>>")
    return seen.withColumn("closer", closer_in(F.coalesce("members", none))).select("qid", "uid", "d2", "closer")


def nearest_members(facilities, sites, k) -> DataFrame:
    """Half-plane members: the nearest facilities of each of six sectors, some k of them."""
    rows = shifted(facilities, sites).where("n2 > 0").withColumn("sector", G.sector6(F.col("gx"), F.col("gy")))
    rank = F.row_number().over(Window.partitionBy("qid", "sector").orderBy("n2", "id"))
    rows = rows.withColumn("rank", rank).where(F.col("rank") <= SEEDS_PER_SECTOR * k)
    return materialise(rows.groupBy("qid").agg(F.array_sort(F.collect_list(F.struct("n2", "gx", "gy", "id"))).alias("members")), "members")


def by_kernel(users, facilities, sites, sets, k, method) -> DataFrame:
    """Users that a method's filter keeps: qid, uid, ux, uy, px, py, d2. The filters travel with the function: their size
    depends on the sites and k, not on the data."""
    world = facilities.unionByName(users.select(*facilities.columns)).agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    filters = []
    for r in sites.join(F.broadcast(sets), "qid", "left").collect():
        box = [r["qx"], r["qy"], r["qx"], r["qy"]] if world[0] is None else [min(world[0], r["qx"]) - 1, min(world[1], r["qy"]) - 1, max(world[2], r["qx"]) + 1, max(world[3], r["qy"]) + 1]
        g = np.array([(m["gx"], m["gy"]) for m in r["members"] or []], np.int64).reshape(-1, 2)
        filters.append((r["qid"], (r["qx"], r["qy"]), [box[0] - r["qx"], box[1] - r["qy"], box[2] - r["qx"], box[3] - r["qy"]], g))

    def keep(batches):
        built = []
        for qid, site, box, g in filters:
            s = strategy(method, k, box)
            for row in g:
                s.add(row)
            if hasattr(s, "finish"):
                s.finish()
            built.append((qid, np.array(site), s))
        for batch in batches:
            ids = batch.column("id").to_numpy(zero_copy_only=False)
            xy = np.stack([batch.column(c).to_numpy(zero_copy_only=False) for c in ("x", "y")], 1)
            for qid, site, s in built:
                p = xy - site
                on = np.flatnonzero(s.keep_points(p)) if len(p) else np.zeros(0, np.int64)
                d = (p[on] ** 2).sum(1)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(x, pa.int64()) for x in (np.full(len(on), qid), ids[on], xy[on, 0], xy[on, 1], p[on, 0], p[on, 1], d)],
                    ["qid", "uid", "ux", "uy", "px", "py", "d2"],
                )

    return users.select("id", "x", "y").mapInArrow(keep, "qid long, uid long, ux long, uy long, px long, py long, d2 long")


def cell(v: Column, level: Column) -> Column:
    return F.floor(v / F.pow(F.lit(2.0), level)).cast("long")


def with_room(candidates: DataFrame, places: DataFrame, k: int) -> DataFrame:
    """The candidates (qid, ux, uy, d2) but for those with k facilities in cells that lie inside their open disc as a whole;
    places: fx, fy, n.

    Of cells by powers of two, first the largest own one that surely lies inside, then, for who is left, up to 25 of half its side.
    Only counts of cells are joined, so crowded cells cost one row for each disc.
    """
    root = F.floor(F.log2(F.sqrt(F.col("d2") / 2))).cast("int")
    for down, reach in ((0, 0), (1, 2)):
        side = F.array(*map(F.lit, range(-reach, reach + 1)))
        discs = candidates.where("d2 >= 2").select("qid", "ux", "uy", "d2", (root - down).alias("level")).distinct().where("level >= 0")
        levels = [r[0] for r in discs.select("level").distinct().collect()]  # 27 at most
        if not levels:
            continue
        inside = discs.withColumn("dx", F.explode(side)).withColumn("dy", F.explode(side))
        inside = inside.withColumn("cx", cell(F.col("ux"), F.col("level")) + F.col("dx")).withColumn("cy", cell(F.col("uy"), F.col("level")) + F.col("dy"))
        width = F.pow(F.lit(2.0), "level").cast("long")
        far = lambda u, c: F.greatest(F.col(u) - F.col(c) * width, (F.col(c) + 1) * width - 1 - F.col(u))  # noqa: B023, E731
        inside = inside.where(far("ux", "cx") * far("ux", "cx") + far("uy", "cy") * far("uy", "cy") < F.col("d2"))
        cells = places.withColumn("level", F.explode(F.array(*map(F.lit, sorted(levels)))))
        cells = cells.groupBy("level", cell(F.col("fx"), F.col("level")).alias("cx"), cell(F.col("fy"), F.col("level")).alias("cy")).agg(F.sum("n").alias("n"))
        full = inside.join(cells, ["level", "cx", "cy"]).groupBy("qid", "ux", "uy").agg(F.sum("n").alias("n")).where(F.col("n") >= k)
        candidates = materialise(candidates.join(full.select("qid", "ux", "uy"), ["qid", "ux", "uy"], "left_anti"), "room")
    return candidates


def range_verify(candidates: DataFrame, facilities: DataFrame, k: int | None = None) -> DataFrame:
    """qid, uid, ux, uy, d2 plus closer: facilities in the open disc around the user through the site; given k, of those with k or
    more, the ones that counts of cells show (`with_room`) are left out.

    Discs are put on a grid whose cells are as large as their radius, rounded up to a power of two, so a disc meets nine
    cells at most and the join is an equality of (level, cell); facilities are put on the levels that occur. Candidates of
    one place have one disc for each site.
    """
    places = facilities.groupBy(F.col("x").alias("fx"), F.col("y").alias("fy")).agg(F.count("*").alias("n"))  # a crowded place is one row
    places = materialise(places, "places") if k else places
    candidates = with_room(candidates, places, k) if k else candidates
    level = F.greatest(F.lit(4), F.ceil(F.log2(F.greatest(F.sqrt("d2"), F.lit(1.0))))).cast("int")
    c = candidates.withColumn("level", level)
    levels = sorted(r[0] for r in c.select("level").distinct().collect())  # 27 at most
    if not levels:
        return candidates.withColumn("closer", F.lit(0).cast("long"))
    side = F.array(F.lit(-1), F.lit(0), F.lit(1))
    discs = c.select("qid", "ux", "uy", "d2", "level").distinct().withColumn("dx", F.explode(side)).withColumn("dy", F.explode(side))
    discs = discs.select("qid", "ux", "uy", "d2", "level", (cell(F.col("ux"), F.col("level")) + F.col("dx")).alias("cx"), (cell(F.col("uy"), F.col("level")) + F.col("dy")).alias("cy"))
    f = places.select("fx", "fy", "n", F.explode(F.array(*map(F.lit, levels))).alias("level"))
    f = f.select("fx", "fy", "n", "level", cell(F.col("fx"), F.col("level")).alias("cx"), cell(F.col("fy"), F.col("level")).alias("cy"))
    hit = discs.join(f, ["level", "cx", "cy"]).where(G.d2(F.col("ux"), F.col("uy"), F.col("fx"), F.col("fy")) < F.col("d2"))
    n = hit.groupBy("qid", "ux", "uy").agg(F.sum("n").alias("closer"))
    return candidates.join(n, ["qid", "ux", "uy"], "left").withColumn("closer", F.coalesce("closer", F.lit(0)))


def knn_verify(candidates: DataFrame, facilities: DataFrame, k: int) -> DataFrame:
    """The same verdict by the k-th nearest facility of each candidate user."""
    users = candidates.select(F.col("uid").alias("id"), F.col("ux").alias("x"), F.col("uy").alias("y")).distinct()
    kth = kth_distance(users, facilities, k)
    out = candidates.join(kth, candidates["uid"] == kth["id"]).where(F.col("kd2").isNull() | (F.col("d2") <= F.col("kd2")))
    return out.select("qid", "uid", "d2", F.lit(0).cast("long").alias("closer"))


def by_sextant(users, facilities, sites, k, verify="range") -> DataFrame:
    kept = sextant_candidates(users, facilities, sites, k)
    return knn_verify(kept, facilities, k) if verify == "knn" else range_verify(kept, facilities, k)


def sextant_candidates(users, facilities, sites, k) -> DataFrame:
    found = sextant_bounds(facilities, sites, k).groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("sector", F.col("r2").cast("double")))).alias("m"))
    found = found.select("qid", F.transform(F.sequence(F.lit(0), F.lit(5)), lambda s: F.coalesce(F.try_element_at("m", s), F.lit(G.INFINITE))).alias("bounds"))
    bounds = materialise(with_all_sites(found, sites, 6), "bounds")
    kept = within_bounds(users, bounds, 6, squared=True).join(F.broadcast(sites.select("qid", "qx", "qy")), "qid")
    return materialise(kept.select("qid", "uid", (F.col("px") + F.col("qx")).alias("ux"), (F.col("py") + F.col("qy")).alias("uy"), "d2"), "candidates")


def by_half_planes(users, facilities, sites, k, method) -> DataFrame:
    kept = by_kernel(users, facilities, sites, nearest_members(facilities, sites, k), k, method)
    return range_verify(materialise(kept.select("qid", "uid", "ux", "uy", "d2"), "candidates"), facilities, k)


def kth_distance(users: DataFrame, facilities: DataFrame, k: int) -> DataFrame:
    """id, kd2: squared distance of each user's k-th nearest facility, null if there are fewer.

    Users of one place are one. Grid rounds: a place looks at its 3 x 3 cells and is done if the k-th distance found is
    within them for sure; the others go on with cells four times as wide. Cells are wide enough for k facilities on average
    to start with, or narrower where points crowd in few cells.
    """
    crowd = users.select("id", "x", "y").distinct()
    users = materialise(crowd.groupBy("x", "y").agg(F.min("id").alias("id")), "stands")
    kth = kth_of_places(users, facilities, k)
    return crowd.join(users.select("x", "y", F.col("id").alias("first")), ["x", "y"]).join(kth.select(F.col("id").alias("first"), "kd2"), "first").select("id", "kd2")


def kth_of_places(users: DataFrame, facilities: DataFrame, k: int) -> DataFrame:
    box = facilities.agg(F.count("*"), F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if box[0] < k:
        return users.select("id", F.lit(None).cast("long").alias("kd2"))
    span = max(box[2] - box[1], box[4] - box[3], 1)
    size = max(1, 1 << math.ceil(math.log2(max(1.0, math.sqrt((box[2] - box[1] + 1) * (box[4] - box[3] + 1) * k / box[0])))))
    places = facilities.groupBy("x", "y").agg(F.count("*").alias("n"))  # of a place's facilities, k at most can matter
    facilities = materialise(places.select("x", "y", F.explode(F.sequence(F.lit(1), F.least("n", F.lit(k))))).drop("col"), "places")
    left, done = users.select("id", "x", "y"), None
    far = users.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if far[0] is None:
        return users.select("id", F.lit(None).cast("long").alias("kd2"))
    whole = 2 * max(span, far[1] - box[1], box[2] - far[0], far[3] - box[3], box[4] - far[2], 1)
    pairs = CROWDED * k * users.count()
    while size > 1 and crowded(users, facilities, size) > pairs:
        size = max(1, size // 4)
    while True:
        last = size >= whole
        cell = lambda v: F.floor(F.col(v) / size).cast("long")  # noqa: B023, E731
        side = F.array(F.lit(-1), F.lit(0), F.lit(1))
        u = left.withColumn("dx", F.explode(side)).withColumn("dy", F.explode(side))
        u = u.select("id", "x", "y", (cell("x") + F.col("dx")).alias("cx"), (cell("y") + F.col("dy")).alias("cy"))
        f = facilities.select(F.col("x").alias("fx"), F.col("y").alias("fy"), cell("x").alias("cx"), cell("y").alias("cy"))
        pairs = u.join(f, ["cx", "cy"]).select("id", "x", "y", G.d2(F.col("x"), F.col("y"), F.col("fx"), F.col("fy")).alias("d"))
        rank = F.row_number().over(Window.partitionBy("id").orderBy("d"))
        kth = pairs.withColumn("rank", rank).where(F.col("rank") <= k).where(F.col("rank") == k)
        edge = lambda v: F.least(F.pmod(F.col(v), F.lit(size)), size - F.pmod(F.col(v), F.lit(size)))  # noqa: B023, E731
        sure = size + F.least(edge("x"), edge("y"))
        kth = kth if last else kth.where(F.col("d") < sure * sure)
        kth = materialise(kth.select("id", F.col("d").alias("kd2")), "kth")
        done = kth if done is None else done.unionByName(kth)
        if last:
            return done
        left = materialise(left.join(kth.select("id"), "id", "left_anti"), "left")
        if left.isEmpty():
            return done
        size *= 4


def crowded(users: DataFrame, facilities: DataFrame, size: int) -> int:
    """Pairs of user and facility in one cell."""
    cells = [rows.groupBy(*[F.floor(F.col(c) / size).cast("long").alias(f"c{c}") for c in "xy"]).agg(F.count("*").alias(n)) for rows, n in ((users, "u"), (facilities, "f"))]
    return cells[0].join(cells[1], ["cx", "cy"]).agg(F.coalesce(F.sum(F.col("u") * F.col("f")), F.lit(0))).first()[0]


def by_inverse(users, facilities, sites, k) -> DataFrame:
    """Each user's k-th facility distance once, then all sites: the plan for very many sites."""
    kth = users.select("id", "x", "y").join(kth_distance(users, facilities, k), "id")
    own = G.d2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"))
    pair = kth.join(sites.select("qid", "qx", "qy")).select("qid", F.col("id").alias("uid"), own.alias("d2"), "kd2")
    return pair.where(F.col("kd2").isNull() | (F.col("d2") <= F.col("kd2"))).select("qid", "uid", "d2", F.lit(0).cast("long").alias("closer"))


def by_scan(users, facilities, sites, k) -> DataFrame:
    """The definition: count the facilities closer to each user than each site, until there are k of them.

    Facilities lie in files of the shared folder, in the order of a hash, and are met in steps that grow: a pair of user and
    site that has k closer facilities is done, so most pairs meet a small part of them, and the answers all.
    """
    h = F.xxhash64("id")
    blocks = Blocks(written(facilities.select("id", "x", "y", h.alias("h")).repartitionByRange("h", "id").sortWithinPartitions("h", "id")))
    q = np.array([(r["qid"], r["qx"], r["qy"]) for r in sites.collect()], np.int64).reshape(-1, 3)

    def scan(batches):
        for batch in batches:
            ids, x, y = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("id", "x", "y"))
            mine = (x[:, None] - q[None, :, 1]) ** 2 + (y[:, None] - q[None, :, 2]) ** 2
            closer = np.zeros(mine.shape, np.int64)
            start, step = 0, SCANNED // 256
            while start < len(blocks):
                some = blocks.rows(start, min(start + step, len(blocks)))[:, 1:]
                open_ = np.flatnonzero((closer < k).any(1))
                if not len(open_):
                    break
                for a in range(0, len(open_), max(1, SCANNED * 64 // len(some))):  # a bounded matrix of users by facilities
                    own = open_[a : a + max(1, SCANNED * 64 // len(some))]
                    d = (x[own, None] - some[None, :, 0]) ** 2 + (y[own, None] - some[None, :, 1]) ** 2
                    for i in range(len(q)):
                        on = np.flatnonzero(closer[own, i] < k)
                        closer[own[on], i] += (d[on] < mine[own[on], i][:, None]).sum(1)
                start, step = start + len(some), min(2 * step, SCANNED)
            for i, (qid, _, _) in enumerate(q):
                on = closer[:, i] < k
                yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in (np.full(on.sum(), qid), ids[on], mine[on, i], closer[on, i])], ["qid", "uid", "d2", "closer"])

    return users.select("id", "x", "y").mapInArrow(scan, "qid long, uid long, d2 long, closer long")
