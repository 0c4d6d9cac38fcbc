import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry_points
from conform import engine, measures, ranges, single
from conform.functions.staging import shared_dir
from conform.model import Limits
from conform.operators import segments
from conform.operators.joins import asof_limits
from conform.operators.preds import flags
from conform.queries import ORACLE, QUERIES
from conform.queries.methods import F2, WORKED, worked, worked_pages
from conform.workloads import EV, SETS, ev_user

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS FROM '{sf}/{t}.parquet'")
    return con


def rows(pdf):
    cols = sorted(pdf.columns)
    return cols, sorted(tuple(str(v) for v in r) for r in pdf[cols].itertuples(index=False))


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_query_equals_sql(spark, sf, duck, name):
    assert rows(QUERIES[name](spark, sf).toPandas()) == rows(duck.sql(ORACLE[name]).df())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE)))
def test_query_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_entry(spark):
    assert entry_points.entry(spark).count() > 0
    assert set(entry_points.oracle_sql()) <= set(entry_points.queries())


def test_worked_pages(spark):
    cut = segments.cut_runs(worked(spark, F2), WORKED, 2)
    assert [r["count"] for r in cut.groupBy("seg").count().orderBy("seg").collect()] == [5, 5, 4]
    got = segments.total(engine.cut_and_settle(engine.merged(worked_pages(spark)), WORKED, 2)).first()
    assert (got["n"], got["min_changes"]) == (14, 3)


def test_border_needs_one_joint_solution(spark):
    p = spark.createDataFrame([("a", 0, 1, 0), ("a", 1, 2, 0), ("a", 1, 3, 100), ("a", 2, 4, 100)], "series_id string, seg long, t long, x long")
    lim = Limits(0, 100, -10, 10)
    p = segments.named_by_start(p)
    heads = segments.headers(p, lim)
    apart = segments.borders(heads, lim, joint=False).where("holds = false").count()
    assert apart == 0 and heads.agg(F.sum("cost")).first()[0] == 1  # the ends tested apart give 1
    assert segments.total(segments.settle(p, heads, lim)).first()["min_changes"] == 2


def test_edge_rows(spark):
    rows_ = [("one", 1, 5), ("bad", 1, 50), ("bad", 2, 60), ("null", 1, None), ("null", 2, 3), ("flat", 1, 3), ("flat", 2, 4), ("flat", 3, 3)]
    p = spark.createDataFrame(rows_, "series_id string, t long, x long")
    got = {r["series_id"]: (r["n"], r["min_changes"]) for r in single.conformance(p, Limits(0, 10, 0, 0)).collect()}
    assert got == {"one": (1, 0), "bad": (2, 2), "null": (2, 1), "flat": (3, 1)}
    assert single.conformance(p.where("false"), Limits(0, 10, -1, 1)).count() == 0
    with pytest.raises(Exception, match="two points of one time"):
        single.conformance(spark.createDataFrame([("a", 1, 1), ("a", 1, 2)], "series_id string, t long, x long"), Limits(0, 10, -1, 1)).collect()


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_versions_and_kernel_share_one_exchange(spark, sf):
    for name in ("ord_cust", "li_supp", "ev_user_type"):
        s = SETS[name]
        assert s.placed and exchanges(single.min_changes(s(spark, sf), s.limits, placed=True)) == 1
        assert exchanges(measures.all_costs(s(spark, sf), s.limits, placed=True)) == 1
    assert exchanges(single.min_changes(ev_user(spark, sf), EV)) == 1
    assert exchanges(flags(ev_user(spark, sf), EV)) == 1


def test_value_only_plan_has_no_python(spark, sf):
    from conform import profile

    plan = profile.value_only(ev_user(spark, sf), EV)._jdf.queryExecution().executedPlan().toString()
    assert "Arrow" not in plan and "Sort" not in plan.replace("SortAggregate", "")


def test_header_path_reads_only_the_parts_it_opens(spark, sf, tmp_path):
    p = spark.range(4000).selectExpr("concat('s', id % 4) AS series_id", "id div 4 AS t", "id % 7 AS x", "id div 4 + 1 AS seq")
    lim = Limits(0, 10, -10, 10)
    store = engine.Store.write(engine.paged(p, 25), str(tmp_path / "store"), lim)
    read = lambda df: {r[0] for r in df.select("_metadata.file_path").distinct().collect()}
    plan = engine.classified(engine.page_spans(store.headers(spark)), lim, t_from=30)
    assert plan.where("NOT reuse").count() == 4  # the pages that the time cuts
    some, every = read(store.data(spark, plan.where("NOT reuse"))), read(store.data(spark))
    assert 0 < len(some) < len(every)
    got = engine.page_reuse(spark, store, lim, t_from=30).collect()
    assert {(r["n"], r["min_changes"]) for r in got} == {(970, 0)}
    saved = engine.io_saved(spark, store, lim).first()
    assert (saved["pages"], saved["opened"], saved["points_opened"], saved["bytes_opened"]) == (160, 0, 0, 0) and saved["bytes"] > 0


def test_deployments_agree_on_nulls_and_wide_values(spark, tmp_path):
    import random

    import numpy as np

    from conform import kernels

    r = random.Random(11)
    for turn, lim in enumerate((Limits(0, 10, -1, 1), Limits(5 * 10**9, 5 * 10**9 + 10, -2, 1, 3_600_000_000), Limits(0, 10, 0, None))):
        off = lim.x_min
        rows = [(f"s{k}", t, None if r.random() < 0.2 else off + r.randint(-2, 12), t + 1) for k in range(6) for t in sorted(r.sample(range(60), r.randint(1, 30)))]
        p = spark.createDataFrame(rows, "series_id string, t long, x long, seq long")
        pages = engine.paged(p, 7)
        want = {}
        for k in {x[0] for x in rows}:
            own = [x for x in rows if x[0] == k]
            some = [x for x in own if x[2] is not None]
            want[k] = (len(own), kernels.min_changes(np.array([x[1] for x in some], np.int64), np.array([x[2] for x in some], np.int64), lim)[1] + len(own) - len(some))
        store = engine.Store.write(pages, str(tmp_path / f"store{turn}"), lim, cut=3)
        ways = [engine.merge_all(pages, lim), engine.merge_all_cut(pages, lim, 3), engine.page_reuse(spark, store, lim, 3), segments.total(engine.cut_and_settle(p, lim, 3, span=9))]
        ways += [segments.total(engine.cut_and_settle(p, lim, cut=c, span=s)) for c in ("anchors", "gaps") for s in (None, 9)]
        keep = segments.FEW
        try:  # planned and settled by Spark alone
            segments.FEW = 0
            ways += [engine.merge_all_cut(pages, lim, 3), engine.page_reuse(spark, store, lim, 3)]
        finally:
            segments.FEW = keep
        for got in ways:
            assert {x["series_id"]: (x["n"], x["min_changes"]) for x in got.collect()} == want
        flat = {x["series_id"]: (x["n"], x["min_changes"]) for x in measures.all_costs(p, lim).collect()}
        assert flat == want
        counts = {x["series_id"]: (x["violation_count"], x["mi_count"]) for x in measures.counts(p, lim).collect()}
        assert counts == {x["series_id"]: (x["violation_count"], x["mi_count"]) for x in measures.all_costs(p, lim).collect()}


def test_joined_headers_equal_headers_of_joined_points(spark):
    import random

    r, lim, rows = random.Random(5), Limits(0, 10, -2, 3), []
    for k in range(120):
        t, n = 0, r.randint(2, 9)
        for i in range(n):
            t += r.randint(1, 3)
            rows.append((f"s{k}", int(i >= n // 2), t, None if r.random() < 0.1 else r.randint(-1, 11)))
    p = spark.createDataFrame(rows, "series_id string, seg long, t long, x long")
    both = segments.headers(segments.named_by_start(p), lim)
    own = F.struct(*segments.HEADER)
    got = both.groupBy("series_id").agg(F.count(F.lit(1)).alias("k"), F.min_by(own, "t_start").alias("l"), F.max_by(own, "t_start").alias("r")).where("k = 2")
    got = {x["series_id"]: x["h"] for x in got.select("series_id", segments.combine(F.col("l"), F.col("r"), lim).alias("h")).where("h IS NOT NULL").collect()}
    want = {x["series_id"]: x for x in segments.headers(p.withColumn("seg", F.lit(0).cast("long")), lim).collect()}
    assert len(got) > 10
    for k, h in got.items():
        w = want[k]
        assert [h[c] for c in ("t_start", "t_end", "n", "n_out", "x_first", "x_last", "cost")] == [w[c] for c in ("t_start", "t_end", "n", "n_out", "x_first", "x_last", "cost")]
        assert all(h[c] is None or h[c] == w[c] for c in ("cost_keep_first", "cost_keep_last", "cost_keep_both"))
    assert any(h["cost_keep_both"] is not None for h in got.values())


def test_windows_of_long_series_hold_a_chunk_each(spark):
    p = spark.range(50_000).selectExpr("'one' AS series_id", "id AS t", "IF(id % 1000 = 17, 900, id % 5) AS x")
    lim = Limits(0, 100, -10, 10)
    whole, cut = segments.cut_runs(p, lim, 100), segments.cut_runs(p, lim, 100, span=1000)
    plan = cut._jdf.queryExecution().executedPlan().toString()
    over = [w for w in plan.split("Window [")[1:] if " t#" in w.split("], [")[0] or "x#" in w.split("], [")[0]]
    assert over and all("chunk#" in w.split("windowspecdefinition(")[1] for w in over)
    sizes = lambda df: sorted(x["count"] for x in df.groupBy("seg").count().collect())
    assert sizes(whole) == sizes(cut) and len(sizes(cut)) > 400
    got = segments.total(engine.cut_and_settle(p, lim, 100, span=1000)).first()
    assert (got["n"], got["min_changes"]) == (50_000, 50)


def test_joins_that_are_too_large_to_broadcast(spark, sf):
    p = ev_user(spark, sf)
    many = QUERIES["q_range_join_many"](spark, sf)
    keep = ranges.BROADCAST_ROWS, ranges.LOOPED_ROWS
    want = sorted(map(tuple, many.collect()))
    try:
        ranges.BROADCAST_ROWS = ranges.LOOPED_ROWS = 0
        got = QUERIES["q_range_join_many"](spark, sf)
        assert sorted(map(tuple, got.collect())) == want and len(want) > 100
        assert ranges.combined(ranges.scores(p, ranges.profiled(p, ranges.equal(p, 4), 3_600_000_000))).count() == 15
    finally:
        ranges.BROADCAST_ROWS, ranges.LOOPED_ROWS = keep
    pts = spark.createDataFrame([("a", t) for t in (1, 5, 9, 40)] + [("b", 5)], "series_id string, t long")
    lim = spark.createDataFrame([(3, 30, "x"), (6, 60, "y")], "t_from long, v long, w string")
    for span in (None, 1, 2, 100):
        got = {(r["series_id"], r["t"]): (r["v"], r["w"]) for r in asof_limits(pts, lim, ["v", "w"], span).collect()}
        assert got == {("a", 1): (None, None), ("a", 5): (30, "x"), ("a", 9): (60, "y"), ("a", 40): (60, "y"), ("b", 5): (30, "x")}


def test_places_of_ties_over_ranges(spark):
    import random

    r = random.Random(3)
    rows = [(f"s{i:03}", r.choice([0.0, 0.5, 0.5, 0.5, 0.75, 1.0, 1.0])) for i in range(203)]
    own = spark.createDataFrame(rows, "series_id string, conformance double")
    keep = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        got = {x["series_id"]: x for x in measures.places(own.repartition(8)).collect()}
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", keep)
    order = sorted(rows, key=lambda x: (x[1], x[0]))
    values = sorted({v for _, v in rows})
    for i, (k, v) in enumerate(order):
        place = 1 + sum(w < v for _, w in rows)
        quarter = 1 + (i // 51 if i < 153 else 3)  # 203 in fourths of 51, 51, 51, 50
        assert (got[k]["place"], got[k]["step"], got[k]["quarter"]) == (place, values.index(v) + 1, quarter) and abs(got[k]["share"] - (place - 1) / 202) < 1e-12


def test_queries_without_the_training_data_folders(tmp_path):
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    top = Path(entry_points.__file__).parent
    shutil.copytree(top / "conform", tmp_path / "conform", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(top / "__spark_entry__.py", tmp_path)
    run = "import __spark_entry__ as e; q = e.queries(); assert set(e.oracle_sql()) <= set(q) and 'q_conformance_events' in q and 'pipeline' not in q and not any(n.startswith('op') for n in q)"
    for more in (False, True):  # without corpus_pipeline.py, and with it left behind
        if more and (top / "corpus_pipeline.py").exists():
            shutil.copy(top / "corpus_pipeline.py", tmp_path)
        done = subprocess.run([sys.executable, "-c", run], cwd=tmp_path, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)}, capture_output=True, text=True)
        assert done.returncode == 0, done.stderr


def test_staging_needs_a_shared_folder_on_a_cluster():
    class Conf:
        def get(self, *_):
            return None

    class Context:
        master = "spark://host:7077"

        def getConf(self):
            return Conf()

    class Session:
        conf, sparkContext = Conf(), Context()

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        shared_dir(Session())


def test_streamed_scores_equal_batch(spark, sf, tmp_path):
    from conform.streaming import scores as st

    p = ev_user(spark, sf)
    for i in range(3):
        p.where(F.col("seq") % 3 == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    src = st.points(spark, f"{tmp_path}/in", 10)
    q = (st.scores(src, EV, "0 seconds").writeStream.format("memory").queryName("scored").outputMode("update").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start())
    q.awaitTermination(120)
    got = {r["series_id"]: r for r in spark.sql("SELECT series_id, max(n) AS n, max_by(min_changes, n) AS c, max(late) AS late FROM scored GROUP BY series_id").collect()}
    top = p.agg(F.max("t")).first()[0] // 1000 * 1000
    want = single.conformance(p.where(F.col("t") <= top), EV).collect()
    assert all((got[r["series_id"]]["n"], got[r["series_id"]]["c"]) == (r["n"], r["min_changes"]) for r in want) and len(want) == len(got)


def test_running_state_equals_kernel():
    import random

    import numpy as np

    from conform import kernels
    from conform.streaming.scores import Running

    r = random.Random(9)
    for _ in range(200):
        n = r.randint(1, 12)
        t = sorted(r.sample(range(60), n))
        x = [r.randint(0, 12) for _ in range(n)]
        lim = Limits(0, 10, r.choice([0, -1, -2]), r.choice([0, 1, 3]))
        run = Running(lim)
        for a, b in zip(t, x):
            run.hold(a, b, 0)
        run.advance(1000)
        assert run.cost == kernels.min_changes(np.array(t), np.array(x), lim)[1]


def test_page_stream(spark, sf, tmp_path):
    from conform.streaming import scores as st

    p = ev_user(spark, sf)
    for i in range(2):
        p.where(F.col("seq") % 2 == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    q = st.pages_to(st.points(spark, f"{tmp_path}/in", 1), f"{tmp_path}/store", EV, str(tmp_path / "ck"), 16)
    q.awaitTermination(120)
    store = engine.Store(f"{tmp_path}/store")
    assert store.data(spark).count() == p.count() and store.headers(spark).select("batch").distinct().count() == 2
    got = {r["series_id"]: (r["n"], r["min_changes"]) for r in engine.page_reuse(spark, store, EV, 10).collect()}
    assert got == {r["series_id"]: (r["n"], r["min_changes"]) for r in single.conformance(p, EV).collect()}


def _memory(df, name, mode, path):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(path)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_streamed_windows_sessions_and_joins_equal_batch(spark, sf, tmp_path):
    from conform.streaming import scores as st

    p = ev_user(spark, sf)
    p.unionByName(p.where("seq % 10 = 0")).coalesce(1).write.parquet(str(tmp_path / "in"))  # some arrive twice
    src = lambda: st.clean(st.points(spark, f"{tmp_path}/in", 10), "1 hour")
    assert _memory(src().select("series_id", "t", "ver"), "cleaned", "append", tmp_path / "a").count() == p.count()
    raw = st.points(spark, f"{tmp_path}/in", 10)
    twice = p.unionByName(p.where("seq % 10 = 0")).withColumn("ts", F.timestamp_micros("t"))
    for k, (length, slide) in enumerate((("6 hours", None), ("24 hours", "12 hours"))):
        got = _memory(st.window_counts(raw, EV, length, slide), f"windows{k}", "complete", tmp_path / f"w{k}")
        w = F.window("ts", length, slide) if slide else F.window("ts", length)
        want = twice.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.count_if(~EV.value_ok()).alias("n_out")).select(F.unix_micros("w.start"), "n", "n_out")
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    got = _memory(st.window_counts(raw, EV, "8 hours", kind="session"), "sessions", "complete", tmp_path / "s")
    want = twice.groupBy("series_id", F.session_window("ts", "8 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.count_if(~EV.value_ok()).alias("o")).select("series_id", F.unix_micros("w.start"), "n", "o")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    lim = spark.createDataFrame([("u1", 5), ("u2", 7)], "series_id string, x_max long")
    got = _memory(st.with_limits(raw, lim).groupBy("x_max").count(), "limited", "complete", tmp_path / "l")
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in twice.join(lim, "series_id", "left").groupBy("x_max").count().collect()}
    two = [st.points(spark, f"{tmp_path}/in", 10) for _ in range(2)]
    got = _memory(st.joined(*two, "2 hours"), "pairs", "append", tmp_path / "j")
    a, b = twice.select("series_id", "t", "x"), twice.select(F.col("series_id").alias("s"), F.col("t").alias("u"), F.col("x").alias("y"))
    assert got.count() == a.join(b, (F.col("series_id") == F.col("s")) & (F.abs(F.col("t") - F.col("u")) <= 7_200_000_000)).count()


def test_streamed_scores_are_kept_as_a_table(spark, sf, tmp_path):
    from conform import sinks
    from conform.streaming import scores as st

    p = ev_user(spark, sf)
    for i in range(2):
        p.where(F.col("seq") % 2 == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    q = sinks.scores_to(st.scores(st.points(spark, f"{tmp_path}/in", 1), EV, "40 days"), f"{tmp_path}/scores", str(tmp_path / "ck"))
    q.awaitTermination(120)
    assert sinks.latest_scores(spark, f"{tmp_path}/scores").count() == 15
    assert sinks.all_scores(spark, f"{tmp_path}/scores").count() >= 15


def test_running_state_stays_small_without_a_horizon():
    from conform.streaming.scores import Running

    run = Running(Limits(0, 1000, 0, None))
    for t in range(3000):
        run.hold(t, (t * 7919) % 1000, 0)
        run.advance(t)
        if t % 500 == 0:
            run = Running(run.lim, run.state())
    longest = run.n - run.cost
    assert len(run.active) <= longest < 500


def test_sliding_windows_cover_all_points(spark, sf):
    for name, s in (("q_sliding_conformance", "ev_user"), ("q_sliding_filled", "ev_filled")):
        assert sum(r["n"] for r in QUERIES[name](spark, sf).collect()) == SETS[s](spark, sf).count()
    pts = spark.createDataFrame([("a", t, x) for t, x in ((1, 5), (5, 9), (13, 1), (30, 7))], "series_id string, t long, x long")
    got = {r["t_from"]: (r["x_min"], r["x_max"], r["s_min"], r["s_max"]) for r in ranges.sliding(pts, 24, 12).collect()}
    assert set(got) == {-12, 0, 12, 24} and got[24] == (7, 7, 0, 0) and got[-12] == (-2, 16, 0, 1)  # 7 +- 3 * sqrt 8


def test_not_a_number_counts_and_is_never_kept(spark):
    from conform.workloads import cents

    df = spark.createDataFrame([(1, 2.5), (2, float("nan")), (3, float("inf")), (4, 2.51)], "t long, v double")
    p = df.select(F.lit("s").alias("series_id"), "t", cents("v").alias("x"))
    got = single.conformance(p, Limits(0, 1000, -1, 1)).first()
    assert (got["n"], got["min_changes"]) == (4, 2)


def test_witness_counts_null_values(spark):
    p = spark.createDataFrame([("a", 1, 5), ("a", 2, None), ("a", 3, 9), ("b", 1, 99)], "series_id string, t long, x long")
    got = {(r["series_id"], r["t"]): (r["keep"], int(r["x_num"]) / r["x_den"]) for r in single.witness(p, Limits(0, 10, -2, 2)).collect()}
    assert got == {("a", 1): (True, 5), ("a", 2): (False, 7), ("a", 3): (True, 9), ("b", 1): (False, 0)}
