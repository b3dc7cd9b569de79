"""The worked example: addresses, tries, distances, search traces."""

import random

import pytest

from ontorank.operators import baselines, distance, ontology, pairtrie, scan, search
from ontorank.sources import ontologies as S
from ontorank.sources.collections import Collection

G = S.figure_id


@pytest.fixture(scope="module")
def fig(spark):
    return S.figure(spark)


@pytest.fixture(scope="module")
def six(spark):
    rows = [(d, G(c)) for d, cs in S.SIX.items() for c in cs]
    return Collection.of(spark.createDataFrame(rows, "doc_id long, concept_id long"), ("six",))


def pairs_of(spark, d, q, pair=1):
    return spark.createDataFrame([(pair, "d", G(c)) for c in d] + [(pair, "q", G(c)) for c in q], "pair_id long, side string, concept_id long")


def query(spark, letters, qid=1):
    return spark.createDataFrame([(qid, G(c)) for c in letters], "query_id long, concept_id long")


def test_addresses(fig):
    got = {}
    for r in ontology.path_addresses(fig).collect():
        got.setdefault(r["concept_id"], set()).add(".".join(map(str, r["addr"])))
    assert got[G("I")] == {"1.1.1.1"}
    assert got[G("J")] == {"1.1.1.2", "3.1.1"}
    assert got[G("R")] == {"1.1.1.2.1.1", "3.1.1.1.1"}
    assert got[G("V")] == {"1.1.1.2.2.1.1", "3.1.1.2.1.1"}
    assert got[G("F")] == {"3.1"} and got[G("T")] == {"3.1.2.1.1"} and got[G("H")] == {"3.1.2"} and got[G("L")] == {"3.1.2.2"}


def test_distance_passes_a_common_ancestor(spark, fig):
    d = distance.concept_distance(spark.createDataFrame([(G("G"), G("F"))], "a long, b long"), fig).collect()
    assert [r["dist"] for r in d] == [5]


def test_closure_keeps_the_root(fig):
    up = ontology.ancestor_closure(fig)
    assert up.where(f"concept_id = {fig.root}").collect()[0]["up"] == 0
    assert up.where("concept_id = ancestor_id").count() == fig.concepts.count()


def test_pair_trie(spark, fig):
    pairs = pairs_of(spark, "FRTV", "ILU")
    nodes = pairtrie.pair_trie_nodes(pairs, ontology.path_addresses(fig))
    assert nodes.count() == 15 and nodes.select("concept_id").distinct().count() == 11
    edges = {(r["parent"], r["child"], r["len"]) for r in pairtrie.pair_trie_edges(nodes).collect()}
    want = {("A", "G", 3), ("A", "F", 2), ("G", "I", 1), ("G", "J", 1), ("J", "R", 2), ("J", "V", 3), ("R", "U", 1), ("F", "J", 1), ("F", "H", 1), ("H", "L", 1), ("H", "T", 2)}
    assert edges == {(G(a), G(b), n) for a, b, n in want}
    assert {r["concept_id"]: r["dist"] for r in pairtrie.sweep(nodes, "is_doc", "is_qry").collect()} == {G("I"): 4, G("L"): 2, G("U"): 1}
    assert {r["concept_id"]: r["dist"] for r in pairtrie.sweep(nodes, "is_qry", "is_doc").collect()} == {G("F"): 2, G("R"): 1, G("T"): 3, G("V"): 5}
    size = pairtrie.trie_size(nodes, pairtrie.pair_trie_edges(nodes)).collect()[0]
    assert (size["n_nodes"], size["n_addresses"], size["n_edges"]) == (11, 15, 11)


def test_radix_dag(spark, fig):
    got = {(r["parent"], r["child"], r["len"]) for r in pairtrie.radix_dag(spark.createDataFrame([(1, G(c)) for c in "FRTV"], "doc_id long, concept_id long"), fig).collect()}
    assert got == {(G(a), G(b), n) for a, b, n in {("A", "J", 4), ("A", "F", 2), ("J", "R", 2), ("J", "V", 3), ("F", "J", 1), ("F", "T", 3)}}


def test_insertion_in_any_order(fig):
    rows = ontology.path_addresses(fig).collect()
    at = {tuple(r["addr"]): r["concept_id"] for r in rows}
    own = [(c, a) for a, c in at.items() if c in {G(x) for x in "FRTVILU"}]
    want = {(G(a), G(b), n) for a, b, n in {("A", "G", 3), ("A", "F", 2), ("G", "I", 1), ("G", "J", 1), ("J", "R", 2), ("J", "V", 3), ("R", "U", 1), ("F", "J", 1), ("F", "H", 1), ("H", "L", 1), ("H", "T", 2)}}
    for seed in range(200):
        random.Random(seed).shuffle(own)
        dag = pairtrie.RadixDag(fig.root, at.__getitem__)
        for c, a in own:
            dag.insert_path(c, a)
        assert dag.triples() == want


def test_insertion_on_random_dags():
    """Grown path by path in any order, against the compressed trie that sorted addresses give."""
    for seed in range(120):
        rng = random.Random(seed)
        n = rng.choice([8, 15, 30])
        children = {c: [] for c in range(n)}
        for c in range(1, n):
            for p in rng.sample(range(c), min(c, rng.choice([1, 1, 2, 3]))):
                children[p].append(c)
        at, level = {(): 0}, [((), 0)]
        while level:
            level = [((*a, i), c) for a, p in level for i, c in enumerate(children[p], 1)]
            at |= dict(level)
        chosen = set(rng.sample(range(n), rng.randint(1, 6)))
        own = sorted(a for a, c in at.items() if c in chosen)
        nodes = {(), *own}
        for a, b in zip(own, own[1:]):
            k = next((i for i in range(min(len(a), len(b))) if a[i] != b[i]), min(len(a), len(b)))
            nodes.add(a[:k])
        want = set()
        for a in nodes - {()}:
            k = max(k for k in range(len(a)) if a[:k] in nodes)
            want.add((at[a[:k]], at[a], len(a) - k))
        for _ in range(5):
            order = own[:]
            rng.shuffle(order)
            dag = pairtrie.RadixDag(0, at.__getitem__)
            for a in order:
                dag.insert_path(at[a], a)
            assert dag.triples() == want


def test_address_lookup(spark, fig):
    asked = spark.createDataFrame([([3, 1, 1],), ([1, 1, 1, 2],), ([9],)], "addr array<int>")
    assert {tuple(r["addr"]): r["concept_id"] for r in ontology.concept_at(ontology.path_addresses(fig), asked).collect()} == {(3, 1, 1): G("J"), (1, 1, 1, 2): G("J")}


def test_annotation(spark):
    from ontorank.operators.collection import annotate

    terms = spark.createDataFrame([("bradycardia", 1), ("heart failure", 2), ("cough", 3), ("history of", 4)], "term string, concept_id long")
    texts = ["Absence of bradycardia.", "No evidence of heart failure, severe cough", "pt with hx cough; heart failure", "", None, "not only a mild dry cough"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {(r["doc_id"], r["concept_id"]) for r in annotate(docs, terms).collect()}
    assert got == {(1, 3), (2, 4), (2, 3), (2, 2), (5, 3)}
    assert annotate(docs, terms.limit(0)).count() == 0 and annotate(docs.limit(0), terms).count() == 0


def test_similarity_join_brute_force(spark, fig):
    rng = random.Random(1)
    docs = {d: rng.sample(range(1, 22), rng.choice([1, 2, 3, 4])) for d in range(40)}
    docs |= {100 + d: docs[d] for d in range(5)}
    c = Collection.of(spark.createDataFrame([(d, x) for d, cs in docs.items() for x in cs], "doc_id long, concept_id long"), ("join-test",))
    ids = sorted(docs)
    every = [(i * 1000 + j, s, x) for i in ids for j in ids if i < j for s, d in (("d", i), ("q", j)) for x in docs[d]]
    dist = {r["pair_id"]: r["dist"] for r in distance.lift_distance(spark.createDataFrame(every, "pair_id long, side string, concept_id long"), fig, "similarity").collect()}
    for threshold in (0.0, 0.8, 1.5, 1.99, 2.0, 3.2, 4.5):
        got = {(r["a"], r["b"]): round(r["dist"], 9) for r in scan.similarity_join(fig, c, threshold).collect()}
        assert got == {(p // 1000, p % 1000): round(x, 9) for p, x in dist.items() if x <= threshold}


@pytest.mark.parametrize("method", [distance.lift_distance, pairtrie.pair_distance, pairtrie.pair_distance_kernel, baselines.pairwise_distance])
def test_pair_distances(spark, fig, method):
    pairs = pairs_of(spark, "FRTV", "ILU")
    assert method(pairs, fig, "relevance").collect()[0]["dist"] == 7
    assert method(pairs, fig, "similarity").collect()[0]["dist"] == pytest.approx(61 / 12)


@pytest.mark.parametrize("letters,mode,want", [("FI", "relevance", [4, 2, 2, 3, 5, 8]), ("FI", "similarity", [9 / 2, 3, 2, 3, 29 / 6, 7]), ("ILU", "relevance", [7, 0, 6, 9, 9, 17]), ("ILU", "similarity", [61 / 12, 0, 3, 9 / 2, 6, 32 / 3])])
def test_six_documents(spark, fig, six, letters, mode, want):
    got = {r["doc_id"]: r["dist"] for r in baselines.exhaustive_search(fig, six, query(spark, letters), 6, mode).collect()}
    assert [got[i] for i in range(1, 7)] == pytest.approx(want)


@pytest.mark.parametrize("mode,err,want", [("relevance", 0, (0, 2, 2)), ("relevance", 0.5, (0, 2, 2)), ("relevance", 1, (2, 1, 1)), ("similarity", 0, (0, 3, 4)), ("similarity", 0.5, (1, 2, 2)), ("similarity", 1, (3, 1, 1))])
def test_search_traces(spark, fig, six, mode, err, want):
    early = []
    top, trace = search.frontier_search(fig, six, query(spark, "FI"), 2, err, mode, batch=1, on_result=lambda *x: early.append(x[2]))
    last = trace.orderBy("level").collect()[-1]
    assert (last["probes"], last["covered"], last["level"]) == want
    answer = [2, 3] if mode == "relevance" else [3, 2]
    assert [r["doc_id"] for r in top.orderBy("rank").collect()] == answer and early == answer


def test_phase_of_the_walk_matters(spark):
    o = S.phase(spark)
    n = lambda x: S.figure_id(x, S.PHASE)
    docs = Collection.of(spark.createDataFrame([(1, n("w")), (2, n("t6"))], "doc_id long, concept_id long"), ("phase",))
    top, _ = search.frontier_search(o, docs, spark.createDataFrame([(1, n("o"))], "query_id long, concept_id long"), 1, 0.0)
    assert [(r["doc_id"], r["dist"]) for r in top.collect()] == [(1, 5.0)]


def test_scan_and_refine_and_threshold(spark, fig, six):
    q = query(spark, "FI")
    assert [r["doc_id"] for r in scan.scan_search(fig, six, q, 3).orderBy("rank").collect()] == [2, 3, 4]
    assert [r["doc_id"] for r in scan.scan_similarity(fig, six, q, 3).orderBy("rank").collect()] == [3, 2, 4]
    assert [r["doc_id"] for r in scan.refine_search(fig, six, q, 3)[0].orderBy("rank").collect()] == [3, 2, 4]
    top, cost = baselines.threshold_search(baselines.distance_lists(fig, six, q), q, 2)
    assert [r["dist"] for r in top.orderBy("rank").collect()] == [2, 2]
    assert cost.collect()[0]["sorted_accesses"] > 0


def test_random_dags_all_methods_agree(spark):
    """Trie, kernel, lift and pairwise distances on random DAGs; frontier search against exhaustive ranking."""
    for seed in range(2):
        rng = random.Random(seed)
        n = 24
        children = {}
        for c in range(1, n):
            for p in rng.sample(range(c), min(c, rng.choice([1, 1, 2]))):
                children.setdefault(f"n{p:02d}", []).append(f"n{c:02d}")
        o = S.from_children(spark, children, ("random", seed))
        ids = list(range(1, n + 1))
        rows = [(p, s, c) for p in range(8) for s in "dq" for c in rng.sample(ids, rng.randint(1, 5))]
        pairs = spark.createDataFrame(rows, "pair_id long, side string, concept_id long")
        docs = Collection.of(spark.createDataFrame([(d, c) for d in range(30) for c in rng.sample(ids, rng.randint(1, 4))], "doc_id long, concept_id long"), ("random", seed))
        queries = spark.createDataFrame([(q, c) for q in range(3) for c in rng.sample(ids, 3)], "query_id long, concept_id long")
        for mode in ("relevance", "similarity"):
            results = [sorted((r["pair_id"], round(r["dist"], 9)) for r in f(pairs, o, mode).collect()) for f in (distance.lift_distance, pairtrie.pair_distance, pairtrie.pair_distance_kernel, baselines.pairwise_distance)]
            assert results[0] == results[1] == results[2] == results[3]
            want = sorted(map(tuple, baselines.exhaustive_search(o, docs, queries, 5, mode).collect()))
            top, _ = search.frontier_search(o, docs, queries, 5, rng.choice([0, 0.5, 1]), mode, frontier_cap=rng.choice([5, None]))
            assert [x[:3] for x in sorted(map(tuple, top.collect()))] == [x[:3] for x in want]


def test_invalid_ontologies(spark):
    for children in ({"r": "ab", "a": "c", "c": "a"}, {"r": "a", "s": "b"}):
        with pytest.raises(ontology.OntologyError):
            S.from_children(spark, children, ("bad", str(children)))


def test_wide_parent_orders_by_number(spark):
    o = S.from_children(spark, {"r": [f"c{i:02d}" for i in range(12)]}, ("wide",))
    assert [r["addr"] for r in ontology.path_addresses(o).where("size(addr) > 0").orderBy("addr").collect()] == [[i] for i in range(1, 13)]


def test_edge_cases_of_search(spark, fig, six):
    with pytest.raises(ValueError):
        search.frontier_search(fig, six, spark.createDataFrame([(1, 999)], "query_id long, concept_id long"))
    doubled = query(spark, "FIF").union(spark.createDataFrame([(1, 999)], "query_id long, concept_id long"))
    top, _ = search.frontier_search(fig, six, doubled, 50, 0.5)
    assert [r["dist"] for r in top.orderBy("rank").collect()] == [2, 2, 3, 4, 5, 8]
