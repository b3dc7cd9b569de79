"""The ten operators against libraries, brute force, round trips, SQL and held-out labels; and their edge cases."""

import base64
import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
BIG = "/root/testdata/sf0.01"
DOCS = "doc_id long, text string, lang string, source string, extra string"


@pytest.fixture(scope="module")
def Q():
    from ontorank.llm.queries import QUERIES

    return QUERIES


def edge_docs(spark):
    long = " ".join(f"w{i % 997}" for i in range(30_000))
    rows = [(1, None, "en", "a", "x"), (2, "", "en", None, "x"), (3, "   \n\t", None, "a", None), (4, "one two three", "en", "b", "x"), (4, "one two three", "en", "b", "x"), (None, "null id here", "en", "a", "x"), (5, long, "en", "a", "x"), (6, long + " tail", "en", "a", "x"), (7, "中文 日本語 😀 é\u00a0ß", "de", "c", "x"), (8, "x" * 20_000, "en", "c", "x")]
    return spark.createDataFrame(rows, DOCS)


def empty_docs(spark):
    return spark.createDataFrame([], DOCS)


def sql_rows(sql, sf):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    cur = con.execute(sql)
    names = [d[0] for d in cur.description]
    order = sorted(range(len(names)), key=names.__getitem__)
    return sorted((tuple(r[i] for i in order) for r in cur.fetchall()), key=str)


@pytest.mark.parametrize("name", ["op3_url_filter", "op5_decontaminate", "op6_ngram_join", "op7_mixing"])
def test_against_sql(spark, Q, name):
    from ontorank.llm.queries import ORACLE_SQL

    df = Q[name](spark, SF)
    got = sorted((tuple(r) for r in df.select(*sorted(df.columns)).collect()), key=str)
    assert got == sql_rows(ORACLE_SQL[name], SF)


def test_token_counts_equal_the_library(spark, Q):
    from ontorank import _tokenizer_assets
    import sentencepiece

    from ontorank.llm.token_counts import count_tokens, vocabulary

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    for r in Q["op1_token_counts"](spark, SF).collect():
        assert r["n_tokens"] == len(sp.encode(texts[r["doc_id"]])) and r["n_bytes"] == len(texts[r["doc_id"]].encode()) and r["over_limit"] == (r["n_tokens"] > 4096)
    odd = edge_docs(spark).collect() + [{"text": t} for t in ("<s>a</s>", "<0x0A>", "  a   b  ", "a ▁b", "\x00\r\n", "é" * 99, "▁▁▁ ▁")]
    rows = spark.createDataFrame([(i, r["text"]) for i, r in enumerate(odd)], "doc_id long, text string")
    for r, g in zip(odd, count_tokens(rows, vocabulary(path)).orderBy("doc_id").collect()):
        assert g["n_tokens"] == len(sp.encode(r["text"] or ""))
    assert count_tokens(empty_docs(spark), vocabulary(path)).count() == 0


def test_token_counts_of_long_runs_without_spaces():
    from ontorank import _tokenizer_assets
    import sentencepiece

    from ontorank.llm.token_counts import Merges, vocabulary

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp, merges = sentencepiece.SentencePieceProcessor(model_file=path), Merges(vocabulary(path))
    rng = random.Random(1)
    chinese = "".join(rng.choices("的一是不了人我在有他这中大来上国个到说们为子和你地出道也时年得就那要下以生会自着去之过家学对可她里后", k=5_000))
    thai, mixed = "ภาษาไทยเขียนติดกัน" * 300, "".join(rng.choices("中文かなカナ한국abc12.,é😀", k=5_000))
    for text in (chinese, thai, mixed, f"some words {chinese} more words", "!" * 3_000, "😀" * 3_000):
        assert merges.count(text) == len(sp.encode(text))


def test_language_held_out(spark, Q):
    from ontorank.llm.language import fit, fit_on, identify, log_likelihood

    r = Q["op2_language"](spark, BIG).join(spark.read.parquet(f"{BIG}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out and lang is not null").collect()
    assert len(r) > 200 and np.mean([x["lang"] == x["lang_pred"] for x in r]) > 0.97
    import itertools

    import pyarrow as pa

    # the forward sum against all segmentations listed
    m = fit({"a": {"abab": 3, "ba": 1}, "b": {"bb": 2}}, ["▁", "a", "b", "ab", "▁a", "ba", "abab"])
    from ontorank.llm.language import UNKNOWN, piece_hash

    word = "▁abab"
    at = {int(h): i for i, h in enumerate(m.keys)}
    for lang in (0, 1):
        total = 0.0
        for cuts in itertools.product([0, 1], repeat=len(word) - 1):
            edges = [0, *(i + 1 for i, c in enumerate(cuts) if c), len(word)]
            pieces = [word[i:j] for i, j in zip(edges, edges[1:])]
            total += np.prod([m.prob[at[piece_hash(p)], lang] if piece_hash(p) in at else UNKNOWN if len(p) == 1 else 0 for p in pieces])
        assert log_likelihood(pa.array(["abab"]), m)[0, lang] == pytest.approx(np.log(total))
    docs = edge_docs(spark)
    got = identify(docs, fit_on(docs)).collect()
    assert len(got) == 10 and {x["lang_pred"] for x in got if x["doc_id"] in (1, 2, 3)} == {"und"}
    assert identify(empty_docs(spark), fit_on(empty_docs(spark))).count() == 0
    assert {x["lang_pred"] for x in identify(docs, fit_on(empty_docs(spark))).collect()} == {"und"}


def test_language_words_and_pieces_of_any_length(spark):
    import pyarrow as pa

    from ontorank.llm.language import fit, fit_on, identify, log_likelihood, predicted, vocabulary, with_language

    from ontorank import _tokenizer_assets

    pieces = vocabulary(_tokenizer_assets.path("piece_bpe_32k.model"))
    # a language known by long words alone, and a piece of more characters than any short cut would allow
    m = fit({"a": {"donaudampfschifffahrtsgesellschaft" * 40: 5, "responsibilities": 3}, "b": {"xyz" * 300: 7}}, pieces)
    assert m.longest == max(map(len, pieces)) and len(m.keys) == len({p.lower() for p in pieces})
    # the tables that pieces are found by are some megabytes
    assert sum(x.cell_contents.nbytes for x in m.find.__closure__ if isinstance(x.cell_contents, np.ndarray)) < 32 << 20
    got = log_likelihood(pa.array(["donaudampf" * 2_000, "xyz" * 5_000, "responsibilities"]), m)
    from ontorank.llm import language

    short = pa.array(["donaudampf" * 25, "xyz", "responsibilities"])
    assert np.allclose(log_likelihood(short, m), [language.log_likelihood_of_run(w.as_py(), m, 7) for w in short])
    assert np.isfinite(got).all() and got[0, 0] > got[0, 1] and got[1, 1] > got[1, 0] and got[2, 0] > got[2, 1]
    # every key is found, and nothing else
    assert (m.find(m.keys) == np.arange(len(m.keys))).all() and (m.find(m.keys + np.uint64(1)) == np.where(np.isin(m.keys + np.uint64(1), m.keys), np.searchsorted(m.keys, m.keys + np.uint64(1)), len(m.keys))).all()
    # the score is that of an average word: repeating a text changes nothing
    docs = spark.read.parquet(f"{BIG}/documents.parquet")
    m = fit_on(docs)
    mixed = "the and of to with der die und ist"
    (one, many), score = predicted(pa.array([mixed, f"{mixed} " * 50]), m)
    assert one == many and score[0] == pytest.approx(score[1]) and score[0] < 0.99
    # the pipeline's stage: English by the text, whatever the tag says
    want = {r["doc_id"] for r in identify(docs, m).where("lang_pred = 'en' and score >= 0.5").collect()}
    kept = with_language(docs.withColumn("lang", F.lit("fr")), m, ("en",))
    assert {r["doc_id"] for r in kept.collect()} == want and kept.columns == docs.columns and 0 < len(want) < docs.count()
    tags = {r["doc_id"]: r["lang"] for r in docs.collect()}
    assert {i for i, lang in tags.items() if lang == "en"} - want == set() or sum(lang == "en" and i not in want for i, lang in tags.items()) <= 0.01 * len(tags)
    assert sum(tags[i] != "en" for i in want) <= 0.02 * len(want)


def test_toxicity_held_out(spark, Q):
    from ontorank.llm.toxicity import Grammar, judge, learn

    r = Q["op4_toxicity"](spark, "/root/testdata/sf0.1").join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet").where("toxic is not null"), "doc_id").where("held_out").collect()
    hit = [x for x in r if x["predicted"] == 1]
    assert np.mean([x["toxic"] for x in hit]) > 0.95 and len(hit) > 0.7 * sum(x["toxic"] for x in r)
    docs, labels = edge_docs(spark), spark.createDataFrame([], "doc_id long, toxic int")
    got = judge(docs, learn(docs, labels)).collect()
    assert len(got) == 10 and all(0 <= x["score"] < 0.7 for x in got)
    assert judge(empty_docs(spark), Grammar()).count() == 0


def test_toxicity_clauses():
    from ontorank.llm.toxicity import Grammar

    g = Grammar()
    held = lambda text: {k: n for k, n in g.clause(text).items() if n}
    assert held("you are an idiot") == held("idiot, you") == held("i did not say that, but you are an idiot") == {"aimed": 1}
    assert held("an idiot") == held("not only an idiot") == held("you and many other words behind an idiot") == {"insult": 1}
    assert held("not an idiot") == held("he did not say idiot") == {"denied": 1} and held("reported: an idiot") == held("he said you are an idiot") == {"reported": 1}
    assert held("i will hurt you") == held("you i will hurt") == held("kill you") == held("we are going to kill them") == {"threat": 1}
    assert held("he beat them in the race") == held("i will kill time") == held("i hurt you") == {} and held("i will not hurt you") == {"denied": 1} and held("he said he will kill her") == {"reported": 1}
    assert held("you idiot, moron and more, an idiot") == {"aimed": 2, "insult": 1}
    assert g.matches("Fine day. You idiot! not an idiot") == [0, 1, 0, 1, 0] and g.matches(None) == g.matches("") == [0] * 5
    assert held("an idiot " + "word " * 5_000 + "you") == {"insult": 1}


def test_toxicity_transducers():
    from ontorank.llm import toxicity as T

    one = lambda t, tape: t.heaviest(tape)
    assert one(T.insult_marks(), "ToIoI") == "Toioi"
    assert one(T.threat_marks(), "ToWoVT") == "Toooov"[:4] + "vT" and one(T.threat_marks(), "VT") == "vT" and one(T.threat_marks(), "oVT") == "ooT" and one(T.threat_marks(), "WooooV") == "oooooo"
    assert one(T.target_marks(), "Tooi") == "oooa" and one(T.target_marks(), "ToooI".replace("I", "i")) == "ooooi" and one(T.target_marks(), "iooT") == "aooo" and one(T.target_marks(), "ioooT") == "ioooo" and one(T.target_marks(), "vo") == "oo" and one(T.target_marks(), "voT") == "too"
    assert one(T.negation_marks(), "Nooi") == "oood" and one(T.negation_marks(), "Noooi") == "ooooi" and one(T.negation_marks(), "NLi") == "ooi" and one(T.negation_marks(), "Na") == "od"
    assert one(T.report_marks(), "iRooooatd") == "iooooorrd" and one(T.report_marks(), "RiCi") == "oroi"
    # the composition, against every path through one transducer after the other
    whole, rng = T.grammar_transducer(), random.Random(2)
    for _ in range(400):
        tape = "".join(rng.choices(T.LETTERS, [6, 4, 3, 5, 3, 1, 2, 1, 5], k=rng.randrange(8)))
        ways = [(0.0, tape)]
        for t in (T.insult_marks(), T.threat_marks(), T.target_marks(), T.negation_marks(), T.report_marks()):
            ways = [(w + v, out) for w, read in ways for v, out in t.paths(read)]
        assert sorted(ways) == sorted(whole.paths(tape)) and whole.heaviest(tape) == min((-w, out) for w, out in ways)[1]


def test_url_edges(spark):
    from ontorank.llm.urls import judge_urls, rule_table

    urls = [None, "", "no scheme", "HTTP://A.Example.COM/en/7?x", "x://com/en/1", "x://net", "http://de.net/de/8", "http://a.example.net/de/81#f", "http://org/es/", "http://xorg/es/", "http://u@h:80?q", "http://free-big-bets.example.org/", "http://com/en/\nz"]
    df = spark.createDataFrame([(i, u, "r") for i, u in enumerate(urls)] + [(4, urls[4], "s")], "page_id long, url string, rule string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in judge_urls(df, rule_table(spark)).collect()}
    assert got[0] == got[1] == got[2] == ("", "", None, "allow")
    assert got[3] == ("a.example.com", "/en/7", "example.com/en/7", "allow") and got[4] == ("com", "/en/1", "com/en/", "block")
    assert got[6][2:] == ("net/de/", "block") and got[7][2:] == ("example.net/de/8", "allow") and got[8][2:] == ("org/es/", "block") and got[9][2:] == (None, "allow")
    assert got[10][0] == "u@h:80" and got[11][3] == "block" and got[12] == ("com", "/en/\nz", "com/en/", "block")
    assert judge_urls(df, rule_table(spark)).count() == len(urls) + 1


def test_url_hosts_of_thousands_of_hyphens(spark):
    from ontorank.llm.urls import judge_urls, rule_table

    long = "a-" * 20_000
    urls = [f"http://{long}casino.org/", f"http://casino{'-a' * 20_000}.com/", f"http://{long}-casino.org/", f"http://{long}casino.example.com/en/7", "http://a_b-casino-c.org/", "http://-casino.org/", "http://casino-.org/", "http://cheap-pills.org/", "http://cheap-a-pills.org/", "http://cheap--pills.org/", "http://x.porn-a.org", "http://xporn.org"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in judge_urls(df, rule_table(spark)).collect()}
    assert got[3] == ("example.com/en/7", "allow")
    assert [got[i] for i in range(len(urls)) if i != 3] == [(None, v) for v in ("block", "block", "allow", "block", "allow", "allow", "block", "block", "allow", "block", "allow")]


def test_url_index_of_thousands_of_rules(spark):
    from ontorank.llm.urls import judge_urls, rule_table

    rng = random.Random(4)
    word = lambda: rng.choice(["müller", "shop", "news", "a1", "x", "blog"]) + rng.choice(["", "", str(rng.randrange(50))])
    hosts = [".".join([*(word() for _ in range(rng.choice([1, 2]))), rng.choice(["de", "com"])]) for _ in range(400)]
    path = lambda: rng.choice(["", "/", "/" + word(), f"/{word()}/", f"/{word()}/{word()}"])
    pairs = list({(h, p): (rng.choice(["block", "allow"]), h, p) for h, p in ((rng.choice([*hosts, "de", "com"]), path()) for _ in range(3_000))}.values())
    patterns = [("block", r"(^|\\.)foo\\.", ()), ("block", r"(^|\\.)(one|two)\\.", (("one",), ("two",)))]
    urls = [f"http://{rng.choice(['', '', 'www.', 'foo.', 'two.', 'xfoo.'])}{rng.choice(hosts)}{path()}{rng.choice(['', '1', '/z', '?q'])}" for _ in range(600)]
    urls += [urls[0]] * 50 + [None, "http://müller.de/x/1"]
    pairs.append(("block", "müller.de", "/x/"))
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")

    def judged(url):
        if url is None:
            return "", "", None, "allow"
        rest = url.split("://", 1)[1]
        host, at = re.match(r"([^/?#]*)([^?#]*)", rest).groups()
        fit = [(len(h + p), -i, h + p, v) for i, (v, h, p) in enumerate(pairs) if (host == h or host.endswith("." + h)) and at.startswith(p)]
        if fit:
            return (host, at, *max(fit)[2:])
        return host, at, None, "block" if any(re.search(x[1], host) for x in patterns) else "allow"

    for most, hot in ((50_000, 100_000), (0, 100_000), (50_000, 10)):
        got = {r["page_id"]: tuple(r)[1:] for r in judge_urls(df, rule_table(spark, pairs, patterns), broadcast_rules=most, hot_rows=hot).collect()}
        assert got == {i: judged(u) for i, u in enumerate(urls)}
    assert judge_urls(df.limit(0), rule_table(spark)).count() == 0 and judge_urls(df, rule_table(spark, (), ())).where("verdict = 'allow'").count() == len(urls)


def test_decontaminate_brute_force_and_shuffle_path(spark):
    from ontorank.llm.decontaminate import decontaminate

    rng = random.Random(5)
    vocab = [f"t{i}" for i in range(25)]
    items = [(i, " ".join(rng.choices(vocab, k=rng.choice([0, 3, 10, 14])))) for i in range(20)] + [(20, None), (None, "t1 t2"), (21, "t3")]
    docs = [(i, " ".join(rng.choices(vocab, k=40)) + (" " + (items[i][1] or "")) * 2) for i in range(20)] + [(100, None), (101, ""), (102, "T3, t3!")]
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")

    def words(t):
        return [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").lower()) if w]

    want = {}
    for i, t in docs:
        w, hit, ids = words(t), set(), set()
        for j, u in items:
            v = words(u)
            for win in [v[k : k + 10] for k in range(max(1, len(v) - 9))] if v else []:
                for k in range(len(w) - len(win) + 1):
                    if w[k : k + len(win)] == win:
                        hit.update(range(k, k + len(win)))
                        ids.add(j)
        ids = sorted(str(j) for j in ids if j is not None)
        want[i] = (len(w), len(hit), len(ids), hashlib.sha256(",".join(ids).encode()).hexdigest(), bool(hit))
    for most, places in ((200_000, 1), (0, 1_000_000), (0, 3)):
        got = {r["doc_id"]: tuple(r)[1:6] for r in decontaminate(d, b, broadcast_windows=most, salt_places=places).collect()}
        assert got == want
    clash = d.withColumn("w", F.lit("x")).withColumn("items", F.lit(1)).withColumn("start", F.lit(2))
    assert {r["doc_id"]: tuple(r)[1:6] for r in decontaminate(clash, b.withColumn("window", F.lit(0))).collect()} == want
    assert decontaminate(empty_docs(spark), b).count() == 0
    assert {r["n_hit"] for r in decontaminate(d, b.limit(0)).collect()} == {0}


@pytest.mark.parametrize("hot", [1_000, 3])
def test_near_duplicates_brute_force(spark, monkeypatch, hot):
    from ontorank.llm import ngram_join
    from ontorank.llm.ngram_join import near_duplicates, one_of_each

    monkeypatch.setattr(ngram_join, "HOT", hot)  # by 3, most blocks and classes are hot ones
    monkeypatch.setattr(ngram_join, "COMMON", min(hot, 8))
    rng = random.Random(3)
    docs = []
    passage = [f"p{i}" for i in range(60)]
    for g in range(12):
        base = [f"g{g}w{rng.randrange(400)}" for _ in range(rng.choice([3, 8, 60, 200]))]
        for _ in range(rng.choice([1, 3, 12])):
            w = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
            docs.append(" ".join(w))
    for _ in range(60):  # one passage with short own tails: some pairs are just similar enough
        docs.append(" ".join(passage + [f"o{rng.randrange(10**6)}" for _ in range(rng.randrange(20))]))
    docs += ["", None, "a b c", "A B C", "a b c d e", "a  b\tc d e"]
    df = spark.createDataFrame([(i * 7 % 1009, t, "x") for i, t in enumerate(docs)], "doc_id long, text string, component_id string")

    def grams(t):
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", (t or "").lower()) if x]
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()

    ids, sets = [i * 7 % 1009 for i in range(len(docs))], [grams(t) for t in docs]
    parent = list(range(len(docs)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(docs)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                parent[find(i)] = find(j)
    least = {}
    for i in range(len(docs)):
        least[find(i)] = min(least.get(find(i), 10**9), ids[i])
    want = {(ids[i], len(sets[i]), least[find(i)]) for i in range(len(docs))}
    assert {tuple(r)[:3] for r in near_duplicates(df).collect()} == want
    assert {r["doc_id"] for r in one_of_each(df).collect()} == {c for _, _, c in want}
    got = near_duplicates(edge_docs(spark)).collect()
    assert len(got) == 10 and {r["component_id"] for r in got if r["doc_id"] in (5, 6)} == {5}
    assert one_of_each(edge_docs(spark)).where("doc_id = 4").count() == 1
    assert near_duplicates(empty_docs(spark)).count() == 0


def test_near_duplicates_of_documents_with_several_texts(spark):
    from ontorank.llm.ngram_join import near_duplicates, one_of_each

    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    rows = [(7, a), (7, b), (3, b + " more"), (5, b), (9, a), (8, c), (None, a), (None, c + " x y z"), (None, None)]
    df = spark.createDataFrame([(i, t, i) for i, t in rows], "doc_id long, text string, c long")
    got = {(r["doc_id"], r["component_id"]) for r in near_duplicates(df).collect()}
    assert got == {(7, 3), (3, 3), (5, 3), (9, 3), (8, 8), (None, None)} and near_duplicates(df).count() == len(rows)
    assert sorted((r["doc_id"] or 0) for r in one_of_each(df).collect()) == [0, 0, 0, 3, 8]
    twice = spark.createDataFrame([(1, a), (1, b), (1, a)], "doc_id long, text string")
    assert one_of_each(twice).collect() == one_of_each(twice.repartition(3)).collect() and one_of_each(twice).count() == 1


@pytest.mark.parametrize("sources", [1_000_000, 1])
def test_mixing_edges(spark, monkeypatch, sources):
    from ontorank.llm import mixing
    from ontorank.llm.mixing import mix

    monkeypatch.setattr(mixing, "BROADCAST_SOURCES", sources)
    rng = random.Random(1)
    docs = [(i, " ".join("w" for _ in range(rng.randrange(30))), "en", rng.choice(["a", "b", "c", None]), "x") for i in range(3000)] + [(9000 + i, "big " * 200, "en", "hot", "x") for i in range(1500)]
    df = spark.createDataFrame(docs, DOCS)
    rows = mix(df).join(df.select("doc_id", "source"), "doc_id").collect()
    total = {}
    for r in rows:
        assert 0 <= r["taken"] <= 3 * r["size"]
        t = total.setdefault(r["source"], [0, r["target"]])
        t[0] += r["taken"]
    for took, target in total.values():
        assert abs(took - target) <= 0.01 * target + 250
    assert sum(t for _, t in total.values()) == pytest.approx(sum(r["size"] for r in rows))
    assert mix(edge_docs(spark)).count() == 10 and mix(empty_docs(spark)).count() == 0
    assert sorted(map(tuple, mix(df).collect())) == sorted(map(tuple, mix(df.repartition(7)).collect()))


def test_warc_round_trip(spark, Q, tmp_path):
    from ontorank.llm.warc import dedupe_archives, read_archive, write_archive

    pages = {r["page_id"]: (r["html"] or "").encode() for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    for r in Q["op8_warc_revisits"](spark, SF).collect():
        assert r["payload_bytes"] == len(pages[r["page_id"]]) and r["payload_digest"] == base64.b32encode(hashlib.sha1(pages[r["page_id"]]).digest()).decode()
    rows = [(1, "http://a/\r\nx", "abc\r\n"), (2, None, ""), (3, "u", "\r\n\r\n\r\n"), (4, "u2", "WARC/1.1\r\nX: y\r\n\r\nContent-Length: 3\r\n\r\n\r\n"), (5, "é", "日本\r\n\r"), (None, "n", None), (7, "z", "abc\r\n"), (6, "z", "\n"), (9, "z", "abc\r\n"), (1, "r", "abc\r\n")]
    df = spark.createDataFrame(rows, "page_id long, url string, payload string").coalesce(1).select("*", F.lit(False).alias("revisit"), F.lit(None).cast("long").alias("refers_to"), F.lit(None).cast("string").alias("payload_digest"), F.lit(None).cast("long").alias("payload_bytes"))
    write_archive(df, f"{tmp_path}/raw")
    back = read_archive(spark, f"{tmp_path}/raw", True).collect()
    assert sorted((str(r["page_id"]), r["payload"]) for r in back) == sorted((str(i), p or "") for i, _, p in rows) and all(r["sound"] for r in back)
    for most in (500_000, 0):
        dedupe_archives(spark, f"{tmp_path}/raw", f"{tmp_path}/d{most}", broadcast_revisits=most)
        got = sorted((str(r["page_id"]), r["record_type"], r["refers_to"]) for r in read_archive(spark, f"{tmp_path}/d{most}").collect())
        assert got == sorted([("1", "response", None), ("1", "response", None), ("2", "response", None), ("3", "response", None), ("4", "response", None), ("5", "response", None), ("6", "response", None), ("7", "revisit", 1), ("9", "revisit", 1), ("None", "revisit", 2)])
    dedupe_archives(spark, f"{tmp_path}/raw", f"{tmp_path}/large", least_bytes=3)
    assert {r["record_type"] for r in read_archive(spark, f"{tmp_path}/large").where("payload_bytes < 3").collect()} == {"response"}


def test_neighbours_recall_and_edges(spark, Q):
    from ontorank.llm.neighbours import search

    got = {}
    for r in Q["op9_neighbours"](spark, "/root/testdata/sf0.1").collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    v = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").collect()
    ids, x = np.array([r["vec_id"] for r in v]), np.array([r["embedding"] for r in v], float)
    hits = 0
    for q, rows in got.items():
        d = np.sqrt(((x - x[ids == q][0]) ** 2).sum(1))
        d[ids == q] = np.inf
        want = ids[np.lexsort((ids, d))[:10]]
        hits += len(set(want) & {r[1] for r in rows})
        assert [r[0] for r in sorted(rows)] == list(range(1, 11))
    assert hits >= 9 * len(got)
    rng = np.random.default_rng(0)
    rows = [(i, [1.0, 2.0, 3.0]) for i in range(30)] + [(100 + i, rng.normal(size=3).tolist()) for i in range(40)] + [(200, None), (300, [0.0, 0.0, 0.0]), (400, [1.0, None, 2.0]), (500, [float("nan"), 1.0, 1.0]), (501, [1.0]), (None, [1.0, 1.0, 1.0]), (5, [1.0, 2.0, 3.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    out = search(df, df.where("vec_id in (0, 200, 300, 400, 500)"), 10).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["vec_id"], r["score"]) for r in out] == [(0, i, 0.0) for i in range(1, 11)]
    few = df.where("vec_id in (0, 1, 100)")
    assert search(few, few.where("vec_id = 0"), 10).count() == 2
    assert search(df.limit(0), df.limit(0), 10).count() == 0


def test_neighbours_of_a_clump_with_its_own_list(spark):
    from ontorank.llm.neighbours import search

    rng = np.random.default_rng(0)
    # clumps of four near copies, far from each other: k-means gives some of them a list
    centres = np.repeat(rng.normal(size=(250, 8)), 4, axis=0) * 1000
    x = centres + rng.normal(size=centres.shape) * 1e-3
    x = np.concatenate([x, rng.normal(size=(4, 8)) * 1e-3 + 1e7, rng.normal(size=(1, 8)) - 1e6])
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {}
    for r in search(df, df.select("vec_id"), 10).collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    assert set(map(len, got.values())) == {10} and len(got) == len(x)


def test_neighbours_recall_in_hundreds_of_lists(spark, monkeypatch):
    from ontorank.llm import neighbours as N

    monkeypatch.setattr(N, "LIST_SIZE", 50)
    monkeypatch.setattr(N, "TILE_BYTES", 8 * 16 * 100)  # lists of several slices, and queries of several blocks
    rng = np.random.default_rng(3)
    x = rng.normal(size=(20_000, 16))
    assert N.list_count(len(x)) == 400 and N.probe_count(400) == 60
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {}
    for r in N.search(df, df.where("vec_id % 100 = 0"), 10).collect():
        got.setdefault(r["query_id"], {})[r["vec_id"]] = r["score"]
    hits = 0
    for q, found in got.items():
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        assert all(s == pytest.approx(d[i], abs=1e-12) for i, s in found.items())
        d[q] = np.inf
        hits += len(set(np.argsort(d)[:10].tolist()) & found.keys())
    print("recall", hits / 2000)
    assert len(got) == 200 and hits >= 1900


def test_neighbours_ties_and_extra_columns(spark):
    from ontorank.llm.neighbours import search

    # four corners in many places: the k-th place is always a tie
    x = [(i, [float(i % 4 < 2), float(i % 2), 1.0 + i // 4 * 50]) for i in range(400)]
    df = spark.createDataFrame([(i, v, "v", [1], 0) for i, v in x], "vec_id long, embedding array<double>, vector string, ids array<int>, list int")
    at = np.array([v for _, v in x])
    for q in (0, 37, 399):
        rows = [(r["vec_id"], r["score"]) for r in search(df, df.where(f"vec_id = {q}"), 2).orderBy("rank").collect()]
        d = np.sqrt(((at - at[q]) ** 2).sum(1))
        d[q] = np.inf
        assert [i for i, _ in rows] == np.lexsort((np.arange(400), d))[:2].tolist()


@pytest.mark.parametrize("n", [100_000, 1_000_000])
def test_neighbours_recall_where_lists_are_left_out(n):
    from ontorank.llm.neighbours import FIT_EACH, FIT_VECTORS, RATIO, boundaries, choose, fit, list_count, probe_count

    rng = np.random.default_rng(1)
    x = rng.standard_normal((n, 64), dtype=np.float32)
    lists = fit(x[: max(FIT_VECTORS, FIT_EACH * list_count(n))].astype(float), n)
    count = len(lists.centroids)
    probes = probe_count(count)
    assert probes < count / 4
    asked, norm, hits = rng.choice(n, 100, replace=False), (x * x).sum(1), 0
    rows, cols = choose(lists, x[asked].astype(float), probes, RATIO, np.full(count, n // count), 11)
    for i, a in enumerate(asked):
        d = norm - 2 * x @ x[a]
        d[a] = np.inf
        near = np.argpartition(d, 10)[:10]
        # a neighbour is found if one of its lists is searched
        r, c, _ = boundaries(lists, x[near].astype(float))
        hits += len(set(r[np.isin(c, cols[rows == i])]))
    print(n, count, probes, hits / 1000)
    assert hits >= 950


def test_licenses_brute_force(spark, Q):
    from ontorank.llm.licenses import BASE, WORD, evaluate, postfix, scan_licenses

    def base(text):
        w = re.findall(WORD, (text or "").translate({c: c + 32 for c in range(65, 91)}))
        at = [(i, label) for p, label in BASE.items() for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
        return len(w), len(at), min((i for i, _ in at), default=None), max((i for i, _ in at), default=None), ",".join(sorted({x for _, x in at}))

    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{BIG}/documents.parquet").collect()}
    for r in Q["op10_license_scan"](spark, BIG).collect():
        assert tuple(r)[1:6] == base(texts[r["doc_id"]]) and 0 <= r["score"] <= 1 and set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(","))
    assert postfix("MIT OR (Apache-2.0 AND BSD-3-Clause) WITH x") == ["mit", "apache-2.0", "bsd-3-clause", "and", "x", "with", "or"]
    assert postfix("mit or") is None and postfix("(mit") is None and postfix("mit mit") is None
    assert evaluate("GPL-3.0 OR MIT") == ({"gpl", "mit"}, True) and evaluate("gpl-2.0 and mit")[1] is False and evaluate("foo or bar") == (set(), None)
    odd = [(1, "SPDX-License-Identifier: (MIT OR Apache-2.0) AND GPL-3.0-only\nrest"), (2, "Apache License, apache license. MIT-License; gnu general public license" * 3), (3, None), (4, "cc by cc by nc")]
    got = {r["doc_id"]: r for r in scan_licenses(spark.createDataFrame(odd, "doc_id long, text string")).collect()}
    assert got[1]["labels"] == "apache,gpl,mit" and got[1]["permissive"] is False
    for i, t in odd:
        assert tuple(got[i])[1:6] == base(t)
    assert scan_licenses(edge_docs(spark)).count() == 10 and scan_licenses(empty_docs(spark)).count() == 0


def test_long_license_expressions():
    from ontorank.llm.licenses import Scanner

    long = " OR ".join(["(MIT AND BSD-3-Clause)"] * 60)
    row = Scanner().scan(f"x\nSPDX-License-Identifier: {long} OR ISC\nSPDX-License-Identifier: {long} AND GPL-3.0-only AND {long}\nrest")
    assert row["labels"] == "bsd,gpl,isc,mit" and [len(e.split(" or ")) for e in row["expressions"]] == [61, 119]
    alone = Scanner().scan("License: " + " AND ".join(["MIT"] * 80 + ["GPL-2.0"]))
    assert alone["labels"] == "gpl,mit" and alone["permissive"] is False
    assert Scanner().scan("License: MIT and some prose " + "more " * 100 + "License: GPL-2.0")["labels"] == "gpl,mit"


def test_license_scan_is_linear():
    import time

    from ontorank.llm.licenses import Scanner

    scanner = Scanner()

    def seconds(n):
        t = time.perf_counter()
        row = scanner.scan("mit license: " + "x mit license " * n)
        assert (row["n_base"], row["first_word"], row["last_word"]) == (n + 1, 0, 3 * n)
        return time.perf_counter() - t

    seconds(1_000)
    assert seconds(80_000) < 8 * seconds(20_000) + 1
    row = scanner.scan("SPDX-License-Identifier : " + "(MIT OR ISC) AND " * 10_000 + "GPL-3.0-only\nthe license is here\nLicense-Expression: Zlib")
    assert row["labels"] == "gpl,isc,mit,zlib" and row["permissive"] is False and len(row["expressions"]) == 2
    assert scanner.scan("spdx license identifier: MIT")["labels"] == "" or scanner.scan("spdx license identifier: MIT")["labels"] == "mit"


def test_workers_need_no_package(tmp_path):
    """Executors have the public libraries only: the driver alone has this repository on its path."""
    import subprocess
    import sys
    from pathlib import Path

    script = tmp_path / "job.py"
    script.write_text(f"""
import sys
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
spark.sparkContext.setCheckpointDir("{tmp_path}/shared")
sys.path.insert(0, "{Path(__file__).resolve().parents[2]}")
from ontorank.llm.queries import QUERIES
for name in ("op1_token_counts", "op2_language", "op4_toxicity", "op6_ngram_join", "op8_warc_revisits", "op9_neighbours", "op10_license_scan"):
    assert QUERIES[name](spark, "{SF}").count(), name
print("all ran")
""")
    import os

    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, str(script)], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=600)
    assert "all ran" in done.stdout, done.stderr[-3000:]


def test_pipeline(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    from ontorank.llm.queries import QUERIES as Q

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    first = {r["doc_id"] for r in Q["op4_toxicity"](spark, SF).where("predicted = 0").collect()}
    left = corpus_pipeline.drop_toxic(spark, docs, SF)
    assert {r["doc_id"] for r in left.select("doc_id").collect()} == first and left.columns == docs.columns
    english = {r["doc_id"] for r in Q["op2_language"](spark, SF).where("lang_pred = 'en' and score >= 0.5").collect()}
    assert {r["doc_id"] for r in corpus_pipeline.keep_languages(spark, docs, SF).collect()} == english and len(english) < docs.count()
    near = corpus_pipeline.drop_near_duplicates(spark, docs, SF)
    assert {r["doc_id"] for r in near.collect()} == {r["component_id"] for r in Q["op6_ngram_join"](spark, SF).collect()} and near.columns == docs.columns
    clean = corpus_pipeline.drop_benchmark_leaks(spark, docs, SF)
    assert {r["doc_id"] for r in clean.collect()} == {r["doc_id"] for r in Q["op5_decontaminate"](spark, SF).where("not contaminated").collect()}
    out = corpus_pipeline.run(spark, SF)
    assert out.count() > 30 and set(docs.columns) <= set(out.columns)
    with pytest.raises(Exception):
        corpus_pipeline.drop_toxic(spark, docs.drop("text"), SF)
    e = empty_docs(spark).select("doc_id", "text", "lang", "source", F.lit(0).cast("long").alias("n_chars"))
    for _, stage in corpus_pipeline.STAGES:
        e = stage(spark, e, SF)
        assert e.count() == 0
