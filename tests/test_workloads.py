"""Searches of the same queries share their start; indexes and rankings that the workloads rest on."""

import pytest
from pyspark.core.broadcast import Broadcast

from ontorank.operators import baselines, ontology, scan, search
from ontorank.plans import measures as M
from ontorank.plans import workloads as W
from ontorank.sources import ontologies as S

SF = "/root/testdata/sf0.001"


def as_rows(df):
    return sorted(map(tuple, df.collect()))


def figures(found):
    return [x for x in found if not x[3].startswith("seconds")]


def test_settings_share_a_start(spark, monkeypatch):
    made = []
    monkeypatch.setattr(search, "walked", lambda *x, f=search.walked: made.append(x) or f(*x))
    settings = [{"err": 0.9}, {"err": 0.5, "frontier_cap": 10}]
    got = W.run_settings(spark, SF, "ord", "similarity", 2, settings)
    assert len(made) == 1
    want = [x for s in settings for x in W.run_search(spark, SF, "ord", "similarity", 2, **s)]
    assert len(made) == 3
    assert figures(got) == figures(want) and all(x[4] >= 0 for x in got if x[3].startswith("seconds"))


def test_settings_build_their_plans_once(spark, monkeypatch):
    built = []
    monkeypatch.setattr(W.S, "catalog", lambda *x, f=S.catalog: built.append(x) or f(*x))
    got = W.w4(spark, SF, 1, (0.9, 1.0), ("ord",)).collect()
    assert len(built) == 1
    assert {r["setting"] for r in got} == {f"ord similarity k=10 n_q=5 err={e}" for e in (0.9, 1.0)}


def test_closure_climbed_by_the_driver(spark, monkeypatch):
    children = {"phase": S.PHASE, "figure": S.FIGURE, "cycle": {"r": ["a"], "a": ["b", "d"], "b": ["c"], "c": ["a"]}}
    found = {name: as_rows(ontology.ancestor_closure(S.from_children(spark, c, (name, "climbed"), validate=False))) for name, c in children.items()}
    monkeypatch.setattr(ontology, "climbed", lambda o: None)
    for name, c in children.items():
        assert found[name] == as_rows(ontology.ancestor_closure(S.from_children(spark, c, (name, "levels"), validate=False))), name


@pytest.mark.parametrize("mode", ["relevance", "similarity"])
def test_lift_and_scan_in_tasks(spark, monkeypatch, mode):
    o, c, q = S.catalog(spark, SF), W.collection_of(spark, SF, "cust"), W.queries_for(spark, SF, "cust", mode, 3)
    q = q.union(spark.createDataFrame([(0, -5), (77, -5)], "query_id long, concept_id long"))
    got = baselines.exhaustive_search(o, c, q, 7, mode, "lift")
    plan = got._jdf.queryExecution().sparkPlan().toString()
    assert "MapInArrow" in plan and "Join" not in plan
    one = as_rows((scan.scan_search if mode == "relevance" else scan.scan_similarity)(o, c, q, 7))
    few = as_rows(baselines.lift_search(c, baselines.shared_lifts(o, q.distinct()), 7, mode, cells=20_000))
    refined = scan.refine_search(o, c, q, 7)[0] if mode == "similarity" else None
    assert refined is None or "MapInArrow" in refined._jdf.queryExecution().sparkPlan().toString()
    refined = refined and as_rows(refined)
    for module in (baselines, scan):
        monkeypatch.setattr(module, "shared_lifts", lambda *x: None)
    want = as_rows(baselines.exhaustive_search(o, c, q, 7, mode, "lift"))
    assert len(want) == 21 and as_rows(got) == want and one == want and few == want
    assert refined is None or refined == want == as_rows(scan.refine_search(o, c, q, 7)[0])


def test_walks_and_tries_read_lists_without_a_shuffle(spark, monkeypatch):
    o, c, queries = W.prepared(spark, SF, "ord", "relevance", 2)
    ontology.ancestor_lists(o), ontology.address_lists(o), c.forward
    plans, kind = [], type(o.edges)
    monkeypatch.setattr(kind, "mapInArrow", lambda self, *x, f=kind.mapInArrow: (lambda df: plans.append(df) or df)(f(self, *x)))
    search.start(o, queries).close()
    baselines.exhaustive_search(o, c, queries, 3, "relevance", "pairtrie")
    assert len(plans) == 3 and all("Exchange" not in p._jdf.queryExecution().executedPlan().toString() for p in plans)


def test_addresses_descended_by_the_driver(spark, monkeypatch):
    children = {"phase": S.PHASE, "figure": S.FIGURE, "lone": {"r": ["a"]}}
    found = {name: as_rows(ontology.path_addresses(S.from_children(spark, c, (name, "descended")))) for name, c in children.items()}
    with pytest.raises(ontology.OntologyError):
        ontology.path_addresses(S.from_children(spark, S.PHASE, ("phase", "many")), 10)
    monkeypatch.setattr(ontology, "descended", lambda *x: None)
    for name, c in children.items():
        assert found[name] == as_rows(ontology.path_addresses(S.from_children(spark, c, (name, "by levels")))), name


@pytest.mark.parametrize("mode", ["relevance", "similarity"])
def test_trie_nodes_of_address_lists(spark, mode):
    o, c = S.phase(spark), W.C.Collection.of(spark.createDataFrame([(d, x) for d in range(9) for x in range(1 + d % 3, 16, 1 + d)], "doc_id long, concept_id long"), ("phase", "nodes", mode))
    q = spark.createDataFrame([(1, 3), (1, 9), (2, 14), (3, 99)], "query_id long, concept_id long")
    got = baselines.exhaustive_search(o, c, q, 4, mode, "pairtrie")
    assert as_rows(got) == as_rows(baselines.exhaustive_search(o, c, q, 4, mode, "lift"))


def test_single_runs_leave_nothing_shared(spark, monkeypatch):
    shared, gone, context = [], [], type(spark.sparkContext)
    monkeypatch.setattr(context, "broadcast", lambda self, x, f=context.broadcast: (lambda b: shared.append(b) or b)(f(self, x)))
    monkeypatch.setattr(Broadcast, "destroy", lambda self, *x, f=Broadcast.destroy: gone.append(self) or f(self, *x))
    times = W.single_times(spark, SF, "ord", "relevance", 2).groupBy("method").count()
    assert as_rows(times) == [("exhaustive", 2), ("frontier", 2), ("scan", 2)]
    assert len(shared) >= 6 and {id(b) for b in shared} == {id(b) for b in gone}


@pytest.mark.parametrize("probed", [True, False])
def test_search_figures_take_no_job(spark, probed):
    rows = [(q, level, 10 * q + level, 5, level * q * probed, level, level * probed, None, 1.0, 0.5 * q, 0.25, 0.0, 2.0 * level) for q in (1, 2, 5) for level in range(q + 1)]
    trace = search.told(spark, rows, search.TRACE)
    assert trace.collect() == spark.createDataFrame(rows, search.TRACE).collect() and search.told(spark, [], search.TOPK).collect() == []
    profile, cost, precise, phases = (f(trace).collect() if f is not M.phase_times else f(trace) for f in (M.trace_profile, M.probe_count, M.probe_precision, M.phase_times))
    spark.sparkContext.setJobGroup(f"figures {probed}", "")
    got = M.search_figures(trace)
    jobs = spark.sparkContext.statusTracker().getJobIdsForGroup(f"figures {probed}")
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    mean = lambda x: sum(x) / len(x) if x else None
    want = {"probes": mean([r["probes"] for r in cost]), "covered": mean([r["covered"] for r in cost]), "levels": mean([r["levels"] for r in profile]), "frontier_peak": float(max(r["frontier_peak"] for r in profile)), "precision": mean([r["precision"] for r in precise if r["precision"] is not None])}
    assert got == pytest.approx(want | {f"seconds_{p}": x for p, x in phases.items()}) and list(jobs) == []


@pytest.mark.parametrize("mode", ["relevance", "similarity"])
def test_lifts_of_a_large_ontology_stay_in_tasks(spark, monkeypatch, mode):
    # 8 million lifts were the limit: beyond it all postings' ancestors and all bounds were shuffled and written
    o, c, q = S.catalog(spark, SF), W.collection_of(spark, SF, "cust"), W.queries_for(spark, SF, "cust", mode, 3)
    monkeypatch.setattr(baselines, "remembered", lambda spark, key, make, f=baselines.remembered: 12_000_000 if key[-1] == "lifts in all" else f(spark, key, make))
    assert baselines.LIFTS >= 24_000_000 and baselines.shared_lifts(o, q, 1) is None
    asked = q.union(spark.createDataFrame([(r["query_id"], -x) for r in q.select("query_id").distinct().collect() for x in range(1, 40)], "query_id long, concept_id long"))
    want = as_rows(baselines.exhaustive_search(o, c, q, 5, mode, "pairtrie"))
    assert as_rows(baselines.exhaustive_search(o, c, asked, 5, mode, "lift")) == want
    if mode == "similarity":
        top, candidates = scan.refine_search(o, c, asked, 5)
        assert "Join" not in top._jdf.queryExecution().sparkPlan().toString()
        # concepts that the ontology doesn't know raised the bounds above distances
        assert as_rows(top) == want and all(r["candidates"] >= 5 for r in candidates.collect()) and candidates.count() == 3


def test_queries_share_a_trie_where_nodes_are_few(spark, monkeypatch):
    # a large ontology made a pass over all documents for each query, as if a concept listed nodes for each of the queries' concepts
    from ontorank.operators import pairtrie

    made = []
    monkeypatch.setattr(pairtrie, "_by_trie", lambda *x, f=pairtrie._by_trie: made.append(x) or f(*x))
    o, c, q = S.catalog(spark, SF), W.collection_of(spark, SF, "ord"), W.queries_for(spark, SF, "ord", "relevance", 5, 19)
    held = ontology.address_lists(o).collect()
    monkeypatch.setattr(pairtrie, "CELLS", sum(1 + sum(len(a) for a in r["addrs"]) for r in held))
    assert pairtrie.CELLS < 8 * len(held) * 19
    got = as_rows(baselines.exhaustive_search(o, c, q, 4, "relevance", "pairtrie"))
    assert len(made) == 1 and got == as_rows(baselines.exhaustive_search(o, c, q, 4, "relevance", "lift"))


def test_collection_is_written_once(spark, monkeypatch):
    from ontorank import session

    rows = [(1, 5), (1, 5), (2, 5), (2, None), (None, 7), (2, 8)]
    written = []
    monkeypatch.setattr(session, "cut", lambda df, f=session.cut: written.append(df) or f(df))
    c = W.C.Collection.of(spark.createDataFrame(rows, "doc_id long, concept_id long"), ("written once",))
    assert as_rows(c.postings) == [(1, 5), (2, 5), (2, 8)] and as_rows(c.sizes) == [(1, 1), (2, 2)]
    assert sorted((r["doc_id"], sorted(r["concepts"])) for r in c.forward.collect()) == [(1, [5]), (2, [5, 8])] and len(written) == 1


@pytest.mark.parametrize("mode", ["relevance", "similarity"])
def test_candidates_are_cut_to_what_is_read(spark, mode):
    o, c, q = W.prepared(spark, SF, "ord", mode, 2)
    with W.begun(spark, SF, "ord", mode, 2) as begun:
        w = begun.parts[0]
        state = {x: search.Query(n) for x, n in begun.sizes.items()}
        for level in range(5):
            few, n = search.candidates(w, c, mode, level, state, w.queries, 7)
            most, m = search.candidates(w, c, mode, level, state, w.queries, 10**6)
            assert n == m and all(few[x] == most[x][:7] and most[x] == sorted(most[x]) for x in w.queries)
            for x in w.queries:
                state[x].past.append((level, 8.0, *(most[x][9][:2] if len(most[x]) > 9 else (float("-inf"), 0))))
        assert all(len(x) == n[y] for y, x in most.items()) and sum(n.values())
