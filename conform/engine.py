"""Three deployments: merge all pages; merge and cut; reuse the costs that page headers hold."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import single
from .functions.staging import staged
from .model import Limits
from .operators import segments
from .operators.segments import HEADER, headers, named_by_start, overlap_components, settle, total


def _between(t_from: int | None, t_to: int | None) -> Column:
    ok = F.lit(True)
    if t_from is not None:
        ok &= F.col("t") >= t_from
    if t_to is not None:
        ok &= F.col("t") <= t_to
    return ok


def paged(arrivals: DataFrame, page_size: int = 1024) -> DataFrame:
    """arrivals (series_id, t, x, seq) with page_id and version: pages fill in order of arrival, later pages overwrite."""
    return arrivals.withColumn("page_id", F.expr(f"(seq - 1) div {int(page_size)}")).withColumn("version", F.col("page_id"))


def within_page(pages: DataFrame) -> DataFrame:
    """One row per (series_id, page_id, t), the last to arrive."""
    got = pages.groupBy("series_id", "page_id", "t").agg(F.max(F.struct("version", "seq", "x")).alias("m"))
    return got.select("series_id", "page_id", "t", "m.x", "m.version", "m.seq")


def merged(pages: DataFrame, keys: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """keys, t, x over all pages: the largest version, then seq, survives."""
    got = pages.groupBy(*keys, "t").agg(F.max(F.struct("version", "seq", "x")).alias("m"))
    return got.select(*keys, "t", "m.x")


DATA = "series_id string, page_id long, seg long, t long, x long, version long, seq long, batch long, part long"
HEADS = "series_id string, page_id long, seg long, t_start long, t_end long, n long, n_out long, x_first long, x_last long, cost long, cost_keep_first long, cost_keep_last long, cost_keep_both long, limits_id string, part long, batch long"
POINTS_A_PART, PAGES_A_PART = 2_000_000, 16
LISTED_PARTS = 4096  # parts named in a filter of a scan; beyond it a join prunes them


@dataclass(frozen=True)
class Store:
    """A page store: headers, small and read first, and data, read part by part. A part holds stretches of PAGES_A_PART pages of
    a series; each row knows its page and its segment, which is the page or, where pages are cut at writing, a piece of it."""

    path: str

    @staticmethod
    def write(pages: DataFrame, path: str, lim: Limits, cut: int | None = None, batch: int = 0) -> "Store":
        """Writes a batch of pages; a batch written again replaces itself. cut: pages are cut in every run of that many points without a violation."""
        keys, more = ("series_id", "page_id"), ("version", "seq")
        own = within_page(pages)
        own = segments.cut_runs(own, lim, cut, keys, more=more) if cut else own.withColumn("seg", F.lit(0))
        own = staged(own.withColumn("seg", F.min("t").over(Window.partitionBy(*keys, "seg"))), "pages")
        heads = staged(headers(own, lim, (*keys, "seg")).withColumn("limits_id", F.lit(lim.limits_id)), "page-headers")
        parts = max(8, (heads.agg(F.sum("n")).first()[0] or 0) // POINTS_A_PART)
        part = F.pmod(F.xxhash64("series_id", F.expr(f"page_id div {PAGES_A_PART}")), F.lit(parts)).cast("long")
        own = own.withColumn("part", part).repartition(parts, "part").sortWithinPartitions("part", *keys, "t")
        own.write.mode("overwrite").partitionBy("part").parquet(f"{path}/data/batch={batch}")
        heads.withColumn("part", part).repartition("series_id").sortWithinPartitions("series_id",
            "t_start").write.mode("overwrite").parquet(f"{path}/headers/batch={batch}")
        return Store(path)

    def headers(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema(HEADS).parquet(f"{self.path}/headers")

    def data(self, spark: SparkSession, parts: DataFrame | list[int] | None = None) -> DataFrame:
        """All points, or those of some parts, whose folders alone are read."""
        own = spark.read.schema(DATA).parquet(f"{self.path}/data")
        if parts is None:
            return own
        some = parts if isinstance(parts, list) else [r["part"] for r in parts.select("part").distinct().limit(LISTED_PARTS + 1).collect()]
        if len(some) <= LISTED_PARTS:
            return own.where(F.col("part").isin(some))
        return own if isinstance(parts, list) else own.join(parts.select("part").distinct(), "part", "left_semi")


def merge_all(pages: DataFrame, lim: Limits, t_from: int | None = None, t_to: int | None = None, kernel: str = "quadratic") -> DataFrame:
    """All pages of a series merged, one kernel over the whole."""
    return single.conformance(merged(pages.where(_between(t_from, t_to))), lim, kernel)


def merge_all_cut(pages: DataFrame, lim: Limits, run_len: int = 100, t_from: int | None = None, t_to: int | None = None,
    cut: str = "runs", span: int | None = None) -> DataFrame:
    """As merge_all, with the merged series cut into segments that are computed apart. span: windows hold chunks of that time, for long series."""
    return total(cut_and_settle(merged(pages.where(_between(t_from, t_to))), lim, run_len, cut, span=span))


def cut_and_settle(points: DataFrame, lim: Limits, run_len: int = 100, cut: str = "runs", trace: list | None = None,
    span: int | None = None) -> DataFrame:
    ways = {"runs": lambda: segments.cut_runs(points, lim, run_len, span=span),
        "anchors": lambda: segments.cut_anchors(points, lim, span), "gaps": lambda: segments.cut_gaps(points, lim, span),
            "none": lambda: points.select("series_id", F.lit(0).cast("long").alias("seg"), "t", "x")}
    own = staged(named_by_start(ways[cut]()), "cut")
    heads = headers(own, lim)
    if cut in ("anchors", "gaps", "none"):
        return heads
    return settle(own, heads, lim, trace=trace, most=own.count())  # no segment is empty


def page_spans(heads: DataFrame) -> DataFrame:
    """One row a page from the headers of its segments."""
    return heads.groupBy("series_id", "page_id").agg(F.min("t_start").alias("t_start"), F.max("t_end").alias("t_end"),
        F.sum("n").alias("n"), F.min("limits_id").alias("limits_id"), F.min("part").alias("part"))


def classified(pages: DataFrame, lim: Limits, t_from: int | None = None, t_to: int | None = None) -> DataFrame:
    """pages (one row each) within the time range, with comp and reuse: alone in its component, whole in the range, costs of these limits."""
    h = pages
    if t_from is not None:
        h = h.where(F.col("t_end") >= t_from)
    if t_to is not None:
        h = h.where(F.col("t_start") <= t_to)
    whole = F.lit(True)
    if t_from is not None:
        whole &= F.col("t_start") >= t_from
    if t_to is not None:
        whole &= F.col("t_end") <= t_to
    size = F.count(F.lit(1)).over(Window.partitionBy("series_id", "comp"))
    return overlap_components(h).withColumn("pages", size).withColumn("reuse", (F.col("pages") == 1) & whole & (F.col("limits_id") == lim.limits_id))


def _planned_here(heads: list[dict], lim: Limits, t_from: int | None, t_to: int | None) -> dict[tuple[str, int], dict]:
    """classified() with the headers at hand: by series and page its comp, part, and whether it is reused."""
    pages: dict[tuple[str, int], dict] = {}
    for h in heads:
        p = pages.setdefault((h["series_id"], h["page_id"]), {"t_start": h["t_start"], "t_end": h["t_end"],
            "limits_id": h["limits_id"], "part": h["part"]})
        p["t_start"], p["t_end"] = min(p["t_start"], h["t_start"]), max(p["t_end"], h["t_end"])
    low, high = float("-inf") if t_from is None else t_from, float("inf") if t_to is None else t_to
    pages = {k: p for k, p in pages.items() if p["t_end"] >= low and p["t_start"] <= high}
    end, comp, held, size = None, 0, None, {}
    for k, p in sorted(pages.items(), key=lambda x: (x[0][0] or "", x[1]["t_start"], x[0][1])):
        if k[0] != held or p["t_start"] > end:
            comp, end = comp + 1, p["t_end"]
        held, end = k[0], max(end, p["t_end"])
        p["comp"] = comp
        size[comp] = size.get(comp, 0) + 1
    for p in pages.values():
        p["reuse"] = size[p["comp"]] == 1 and p["t_start"] >= low and p["t_end"] <= high and p["limits_id"] == lim.limits_id
    return pages


def page_segments(spark: SparkSession, store: Store, lim: Limits, run_len: int = 100, t_from: int | None = None, t_to: int | None = None):
    """Headers of all segments before settling, a function that reads the points of those that must be fused, and a bound of the number of
    segments, if one is known. Up to FEW headers are classified on the driver."""
    few = segments.FEW
    heads = store.headers(spark)
    rows = heads.limit(few + 1).toArrow()
    if len(rows) <= few:
        rows = rows.to_pylist()
        pages = _planned_here(rows, lim, t_from, t_to)
        page = "series_id string, page_id long, comp long, part long"
        opened_pages = [(*k, p["comp"], p["part"]) for k, p in pages.items() if not p["reuse"]]
        some, todo = bool(opened_pages), spark.createDataFrame(opened_pages, page)
        held_rows = [h for h in rows if pages.get((h["series_id"], h["page_id"]), {"reuse": False})["reuse"]]
        reused = spark.createDataFrame([tuple(h[c.split()[0]] for c in HEADS.split(", ")) for h in held_rows], HEADS)
        part_of, parts = {(h["series_id"], h["seg"]): h["part"] for h in held_rows}, sorted({p[3] for p in opened_pages})
        most = sum(h["n"] for h in rows) - sum(h["n"] for h in held_rows) + len(held_rows)  # no segment is empty
    else:
        plan = staged(classified(page_spans(heads), lim, t_from, t_to).select("series_id", "page_id", "comp", "reuse", "part"), "page-plan")
        reused = staged(heads.join(plan.where("reuse").select("series_id", "page_id"), ["series_id", "page_id"], "left_semi"), "reused-headers")
        todo = parts = plan.where("NOT reuse")
        some, most, part_of = not todo.isEmpty(), None, {}
    fresh = None
    if some:
        opened = store.data(spark, parts).where(_between(t_from, t_to)).join(todo.select("series_id", "page_id", "comp"), ["series_id", "page_id"])
        keys = ("series_id", "comp")
        own = segments.cut_runs(merged(opened, keys), lim, run_len, keys).withColumn("seg", F.min("t").over(Window.partitionBy(*keys, "seg")))
        fresh = staged(own.select("series_id", "seg", "t", "x"), "opened")

    def fetch(segs: DataFrame, again: list[tuple] | None = None) -> DataFrame:
        held = reused.select("series_id", "seg", "page_id", "part").join(segs, ["series_id", "seg"])
        where = sorted({part_of[k[:2]] for k in again if k[:2] in part_of}) if again is not None and part_of else held
        got = store.data(spark, where).join(held.drop("part"), ["series_id", "page_id", "seg"]).select("series_id", "now", "t", "x")
        return got if fresh is None else got.unionByName(fresh.join(segs, ["series_id", "seg"]).select("series_id", "now", "t", "x"))

    own = reused.select(*HEADER)
    return (own if fresh is None else own.unionByName(headers(fresh, lim).select(*HEADER))), fetch, most


def page_reuse(spark: SparkSession, store: Store, lim: Limits, run_len: int = 100, t_from: int | None = None, t_to: int | None = None) -> DataFrame:
    """Header costs where pages stand alone; page data only where pages overlap, straddle the range, are stale or must be fused."""
    heads, fetch, most = page_segments(spark, store, lim, run_len, t_from, t_to)
    return total(settle(fetch, heads, lim, most=most))


def io_saved(spark: SparkSession, store: Store, lim: Limits, t_from: int | None = None, t_to: int | None = None) -> DataFrame:
    """pages, opened, points, points_opened, bytes, bytes_opened: what header reuse reads of the data before any fusing."""
    plan = staged(classified(page_spans(store.headers(spark)), lim, t_from, t_to), "page-plan")
    got = plan.agg(F.count(F.lit(1)).alias("pages"), F.count_if(~F.col("reuse")).alias("opened"), F.sum("n").alias("points"),
        F.coalesce(F.sum(F.when(~F.col("reuse"), F.col("n"))), F.lit(0)).alias("points_opened"))

    def size(data: DataFrame) -> int:
        return data.select("_metadata.file_path", "_metadata.file_size").distinct().agg(F.coalesce(F.sum("file_size"), F.lit(0))).first()[0]

    return got.withColumns({"bytes": F.lit(size(store.data(spark))).cast("long"),
        "bytes_opened": F.lit(size(store.data(spark, plan.where("NOT reuse")))).cast("long")})
