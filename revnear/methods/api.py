"""reverse_nearest: every method, in both engines, two-set and one-set."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnear.index.pack import build_index
from revnear.replay.spark import replay_answers
from revnear.plans.shared import materialise
from revnear.wave import engine as W
from revnear.wave.paged import by_pages

WAVE = {
    "brute": W.by_scan,
    "inverse_knn": W.by_inverse,
    "sextant": W.by_sextant,
    "sextant_knn": lambda u, f, s, k: W.by_sextant(u, f, s, k, "knn"),
    "arc_wedge": W.by_arcs,
    "exact_zone": W.by_zone,
    **{m: lambda u, f, s, k, m=m: W.by_half_planes(u, f, s, k, m) for m in ("window_trim", "disjoint_cover", "cover_only", "keepall_only", "hull_fence")},
}


def reverse_nearest(users: DataFrame, facilities: DataFrame, sites: DataFrame, k: int = 10, method: str = "arc_wedge", chroma: str = "bi", engine: str = "wave") -> DataFrame:
    """qid, uid, d2, closer, method: the users that have the site among their k closest facilities.

    One-set queries (chroma 'mono') take the facilities for users: each prunes itself unless it stands on the site, so
    they are two-set queries for k + 1 without the site's own row. Null coordinates take no part. Engine 'paged' packs both
    sets first; to use written indexes again, call revnear.wave.paged.by_pages.
    """
    known = lambda df: df.where("id IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL").select("id", "x", "y")
    facilities = known(facilities)
    users = facilities if chroma == "mono" else known(users)
    depth = k + 1 if chroma == "mono" else k
    if engine == "wave":  # the plans pass over the points several times, and these may come from long texts
        facilities, sites = materialise(facilities, "facilities"), materialise(sites, "sites")
        users = facilities if chroma == "mono" else materialise(users, "users")
    sites = W.checked(sites)
    if engine == "replay":
        out = replay_answers(users, facilities, sites, depth, method)
    elif engine == "paged":
        if method != "arc_wedge":
            raise ValueError("the paged engine runs arc_wedge")
        own = build_index(facilities)
        out = by_pages(own if chroma == "mono" else build_index(users), own, sites, depth)
    else:
        out = WAVE[method](users, facilities, sites, depth)
    out = out.where(F.col("closer") < depth)
    if chroma == "mono":
        own = sites.select(F.col("qid").alias("q"), F.col("site_id"))
        out = out.join(F.broadcast(own), F.col("qid") == F.col("q")).where("site_id IS NULL OR uid <> site_id").drop("q", "site_id")
    return out.select("qid", "uid", "d2", F.col("closer").cast("long").alias("closer"), F.lit(method).alias("method"))


def choose(n_sites: int, k: int, n_users: int, n_facilities: int, io_weight: float = 0.0) -> str:
    """A method by the rankings: arcs where CPU counts, cover or zone where pages do, all-users plans for many sites."""
    if n_sites * 100 >= n_facilities:
        return "inverse_knn"
    if io_weight <= 1:
        return "arc_wedge"
    return "exact_zone" if n_users > 2 * n_facilities else "disjoint_cover"
