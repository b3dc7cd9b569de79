"""Entries of the catalogue against their SQL on the smallest tables; plans; measures; the entry module."""

import duckdb
import pytest

from ontorank.catalogue import ORACLE_SQL, QUERIES

SF = "/root/testdata/sf0.001"
SLOW = ("workload_",)


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def plain(v):
    return str(int(v)) if isinstance(v, float) and v == int(v) else str(v)


@pytest.mark.parametrize("name", [n for n in QUERIES if n in ORACLE_SQL and not n.startswith(SLOW)])
def test_query_equals_sql(spark, con, name):
    df = QUERIES[name](spark, SF)
    got = sorted(tuple(map(plain, r)) for r in df.select(*sorted(df.columns)).collect())
    cur = con.execute(ORACLE_SQL[name])
    names = [d[0] for d in cur.description]
    order = sorted(range(len(names)), key=names.__getitem__)
    assert sorted(df.columns) == sorted(names)
    assert got == sorted(tuple(plain(r[i]) for i in order) for r in cur.fetchall())


def test_not_in_without_a_broadcast_of_its_keys(spark, tmp_path):
    from ontorank.operators.relational import SUBQUERIES

    part, items = "p_partkey long", "l_partkey long, l_returnflag string"
    cases = {"plain": ([1, 2, 3, 3, None], [(1, "R"), (1, "R"), (2, "N"), (None, "N")]), "null": ([1, 2, None], [(1, "R"), (None, "R")]), "none": ([1, None], [(1, "N")]), "only-null": ([1, None], [(None, "R")])}
    for name, (p, li) in cases.items():
        spark.createDataFrame([(x,) for x in p], part).write.parquet(f"{tmp_path}/{name}/part.parquet")
        spark.createDataFrame(li, items).write.parquet(f"{tmp_path}/{name}/lineitem.parquet")
        c = duckdb.connect()
        for t in ("part", "lineitem"):
            c.execute(f"create view {t} as select * from '{tmp_path}/{name}/{t}.parquet/*.parquet'")
        df = QUERIES["op_sub_in"](spark, f"{tmp_path}/{name}")
        as_text = lambda rows: sorted(str(r[0]) for r in rows)
        assert as_text(df.collect()) == as_text(c.execute(SUBQUERIES["sub_in"]).fetchall()), name
        plan = df._jdf.queryExecution().sparkPlan().toString()
        assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_pairwise_takes_a_concept_and_a_query_once(spark):
    from ontorank.operators import baselines, distance
    from ontorank.sources import ontologies as S

    o = S.catalog(spark, SF)
    ids = [r["concept_id"] for r in o.concepts.where("kind = 'part'").orderBy("concept_id").limit(60).collect()]
    # pairs of three queries, one of them with an unknown concept and a repeated one; pair 999 has no document and 998 no query
    rows = [(i, "d", c) for i in range(300) for c in ids[i % 5 : i % 5 + 30]] + [(i, "q", c) for i in range(300) for c in ids[20 * (i % 3) : 20 * (i % 3) + 20]]
    rows += [(0, "q", -7), (0, "d", -8), (0, "q", ids[0]), (0, "d", ids[0]), (999, "q", ids[0]), (998, "d", ids[0])]
    pairs = spark.createDataFrame(rows, "pair_id long, side string, concept_id long")
    as_rows = lambda df: sorted((r["pair_id"], round(r["dist"], 9)) for r in df.collect())

    def widest(plan) -> int:
        """Rows of the operator that gave most."""
        kind = plan.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return widest(plan.executedPlan())
        if kind.endswith("QueryStageExec"):
            return widest(plan.plan())
        n, below = plan.metrics().get("numOutputRows"), plan.children()
        return max([n.get().value() if n.isDefined() else 0, *(widest(below.apply(i)) for i in range(below.size()))])

    for mode in ("relevance", "similarity"):
        df = baselines.pairwise_distance(pairs, o, mode)
        assert as_rows(df) == as_rows(distance.lift_distance(pairs, o, mode)) and df.count() == 300
        df.collect()
        # it made a row for each concept pair of each pair and common ancestor
        assert 0 < widest(df._jdf.queryExecution().executedPlan()) < 2 * 300 * 30 * 20


def test_exhaustive_pair_trie_deals_bare_concepts(spark):
    from ontorank.operators import baselines
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    o, c = S.catalog(spark, SF), C.customers(spark, SF)
    as_rows = lambda df: sorted((r["query_id"], r["rank"], r["doc_id"], round(r["dist"], 9)) for r in df.collect())
    for mode in ("relevance", "similarity"):
        q = queries_for(spark, SF, "cust", mode, 3)
        df = baselines.exhaustive_search(o, c, q, 20, mode, "pairtrie")
        assert as_rows(df) == as_rows(baselines.exhaustive_search(o, c, q, 20, mode, "lift")) and df.count() == 60
        # addresses went through shuffles, a row for each prefix of each of them
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert "MapInArrow" in plan and "transform(" not in plan


def test_exhaustive_pair_trie_broadcasts_no_addresses(spark, monkeypatch):
    from ontorank.operators import baselines
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    o, c = S.catalog(spark, SF), C.customers(spark, SF)
    as_rows = lambda df: sorted((r["query_id"], r["rank"], r["doc_id"], round(r["dist"], 9)) for r in df.collect())
    # documents and queries in parts, too
    for cells in (8_000_000, 1):
        monkeypatch.setattr("ontorank.operators.pairtrie.TASK_CELLS", cells)
        monkeypatch.setattr("ontorank.operators.pairtrie.CELLS", cells)
        for mode in ("relevance", "similarity"):
            q = queries_for(spark, SF, "cust", mode, 3)
            df = baselines.exhaustive_search(o, c, q, 20, mode, "pairtrie")
            assert as_rows(df) == as_rows(baselines.exhaustive_search(o, c, q, 20, mode, "lift"))
            # the driver built a table of all concepts' addresses
            assert "Join" not in df._jdf.queryExecution().optimizedPlan().toString()


def test_places_in_lists_make_no_row_for_a_document_and_a_list(spark):
    from pyspark.sql import functions as F

    from ontorank.operators import baselines
    from ontorank.operators.ontology import ancestor_closure
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    o, c = S.catalog(spark, SF), C.ordered(spark, SF)
    lists = baselines.distance_lists(o, c, queries_for(spark, SF, "ord", "similarity", 3)).cache()
    at = lists.join(c.sizes.orderBy("doc_id").limit(7).select("doc_id"), "doc_id").select(F.col("doc_id").alias("query_id"), "concept_id", F.col("dist").alias("mine"), "rank")
    want = {(r["query_id"], r["concept_id"]): r["rank"] for r in at.collect()}
    wanted = lists.select("concept_id").distinct().join(ancestor_closure(o), "concept_id")
    for cells in (1, 8_000_000):
        df = baselines.list_places(o, c, wanted, at.drop("rank"), cells)
        assert {(r["query_id"], r["concept_id"]): r["reads"] for r in df.collect()} == want and len(want) > 20


def test_distances_reach_every_customer(spark, con):
    want = {r[0] for r in con.execute("select distinct o_custkey from orders join lineitem on l_orderkey = o_orderkey").fetchall()}
    for name in ("doc_query_distance_all", "doc_doc_distance_all", "pairtrie_similarity_all"):
        assert {r["pair_id"] for r in QUERIES[name](spark, SF).select("pair_id").collect()} == want and len(want) > 20


def test_every_query_has_sql_or_is_known_not_to():
    assert {n for n in QUERIES if n not in ORACLE_SQL} == {*(f"workload_w{i}" for i in range(1, 15)), "frontier_text"}


def test_text_search_equals_one_scan(spark):
    from ontorank.catalogue import text_queries
    from ontorank.operators import scan
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    want = scan.scan_similarity(S.affix(spark, SF), C.turns(spark, SF), text_queries(spark, SF), 5)
    as_rows = lambda df: sorted((r["query_id"], r["rank"], r["doc_id"], round(r["dist"], 9)) for r in df.collect())
    assert as_rows(QUERIES["frontier_text"](spark, SF)) == as_rows(want)


def test_scan_is_pruned_and_pushed_down(spark):
    plan = QUERIES["op_scan_pushdown"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_partkey)" in plan and "l_extendedprice" not in plan


def test_measures(spark):
    from ontorank.plans import measures as M

    times = spark.createDataFrame([("a", 1.0), ("a", 1.1), ("a", 0.9), ("b", 3.0), ("b", 3.2), ("b", 2.9)], "method string, seconds double")
    t, p = M.welch_t(times, "a", "b")
    assert t < -10 and p < 0.001
    assert M.student_tail(2.228, 10) == pytest.approx(0.05, abs=1e-3)
    growth = spark.createDataFrame([("q", float(n), float(n * n)) for n in (3, 5, 10, 19)], "method string, n double, seconds double")
    assert M.growth_slope(growth).collect()[0]["slope"] == 2.0
    assert M.speedup(1, 100)[1] == 99


def test_precision_and_phases_of_a_search(spark):
    from ontorank.operators.search import frontier_search
    from ontorank.plans import measures as M
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    q = queries_for(spark, SF, "ord", "relevance", 2)
    for err in (0.0, 1.0):
        top, trace = frontier_search(S.catalog(spark, SF), C.ordered(spark, SF), q, 5, err, reuse_covered=err > 0)
        last = {r["query_id"]: r for r in trace.orderBy("level").collect()}
        got = {r["query_id"]: r["precision"] for r in M.probe_precision(trace).collect()}
        for i, r in last.items():
            # without covered results, every result was probed
            assert 0 <= r["probe_hits"] <= min(5, r["probes"]) and (r["probe_hits"] == 5 or err > 0)
            assert got[i] == (pytest.approx(r["probe_hits"] / r["probes"]) if r["probes"] else None)
        phases = M.phase_times(trace)
        assert set(phases) == {"expand", "index", "bound", "distance"} and phases["expand"] > 0 and phases["index"] > 0


def test_search_takes_few_jobs_for_many_probes(spark):
    from ontorank.operators import scan
    from ontorank.operators.search import frontier_search
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    o, c, q = S.catalog(spark, SF), C.ordered(spark, SF), queries_for(spark, SF, "ord", "relevance", 2)
    as_rows = lambda df: sorted((r["query_id"], r["rank"], r["doc_id"], r["dist"]) for r in df.collect())
    want = as_rows(scan.scan_search(o, c, q, 5))
    frontier_search(o, c, q, 5)  # makes the indexes
    # read: many at a time, and so few that heads must be read anew; both ways of touching documents
    for read, near, most in ((2048, 0.05, 60), (64, 0.05, 10_000), (2048, 0.0, 60), (2048, 1.0, 60)):
        with pytest.MonkeyPatch.context() as m:
            m.setattr("ontorank.operators.search.READ", read)
            m.setattr("ontorank.operators.search.NEAR", near)
            spark.sparkContext.setJobGroup(f"search-{read}-{near}", "")
            top, trace = frontier_search(o, c, q, 5, 0.25, batch=1, reuse_covered=False)
            jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"search-{read}-{near}"))
            spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        probes = sum(r["p"] for r in trace.groupBy("query_id").agg({"probes": "max"}).toDF("query_id", "p").collect())
        # it ran several jobs for each probe
        assert as_rows(top) == want and probes > 20 and 0 < jobs < most, (read, near, probes, jobs)


def test_walks_are_shared_in_parts(spark, monkeypatch):
    from ontorank.operators.search import frontier_search
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    o, c, q = S.catalog(spark, SF), C.customers(spark, SF), queries_for(spark, SF, "cust", "similarity", 2)
    as_rows = lambda df: sorted(tuple(x for n, x in r.asDict().items() if not n.startswith("seconds")) for r in df.collect())
    whole = [as_rows(df) for df in frontier_search(o, c, q, 5, 0.5, "similarity")]
    monkeypatch.setattr("ontorank.operators.search.CELLS", 1)
    monkeypatch.setattr("ontorank.operators.search.TASK_CELLS", 1)
    assert [as_rows(df) for df in frontier_search(o, c, q, 5, 0.5, "similarity")] == whole


def test_shared_folder_and_indexes(spark, tmp_path):
    from ontorank import session

    inside = []
    with session.scratch(spark):
        inside.append(session.cut(spark.range(5)).inputFiles()[0])
        kept = session.kept(spark, ("test-kept", 1), lambda: spark.range(3).toDF("x"))
    import os

    assert not os.path.exists(inside[0].removeprefix("file://").removeprefix("file:")) and kept.count() == 3
    # an index of a table that changed is made anew
    for n in (2, 4):
        spark.range(n).write.mode("overwrite").parquet(f"{tmp_path}/t.parquet")
        assert session.kept(spark, (str(tmp_path), "rows"), lambda: spark.read.parquet(f"{tmp_path}/t.parquet")).count() == n


def test_planner(spark):
    from ontorank.plans.planner import choose
    from ontorank.plans.workloads import queries_for
    from ontorank.sources import collections as C
    from ontorank.sources import ontologies as S

    q = queries_for(spark, SF, "ord", "relevance", 1)
    assert choose(S.catalog(spark, SF), C.ordered(spark, SF), q, 0) == "frontier"
    assert choose(S.catalog(spark, SF), C.ordered(spark, SF), q, 8) == "scan"


def test_bucketed_index(spark):
    from ontorank.sources import collections as C

    forward, inverted = C.ordered(spark, SF).save("ord_index", 4)
    assert forward.count() == inverted.count() == C.ordered(spark, SF).postings.count()
    assert "Exchange" not in forward.groupBy("doc_id").count()._jdf.queryExecution().executedPlan().toString()


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(QUERIES) <= set(e.queries()) and set(e.oracle_sql()) <= set(e.queries())
