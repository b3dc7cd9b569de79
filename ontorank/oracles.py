"""SQL that the queries are held against: brute force over the closure, in another algorithm than the query's own."""

from __future__ import annotations

ID = "('0x' || substr(md5({}), 1, 15))::BIGINT"


def cid(name: str) -> str:
    return ID.format(name)


CATALOG = f"""
p AS (SELECT p_partkey, p_brand AS b, p_type AS t, p_size AS s, floor((p_size - 1) / 5)::INT AS band, split_part(p_name, ' ', 1) AS a, split_part(p_name, ' ', 2) AS n FROM part),
names AS (
  SELECT DISTINCT x.parent, x.child FROM (SELECT unnest([
    {{'parent': 'root:', 'child': 'head:brand'}}, {{'parent': 'root:', 'child': 'head:type'}}, {{'parent': 'root:', 'child': 'head:band'}}, {{'parent': 'root:', 'child': 'head:adj'}}, {{'parent': 'root:', 'child': 'head:noun'}},
    {{'parent': 'head:brand', 'child': 'brand:' || b}}, {{'parent': 'head:type', 'child': 'type:' || t}}, {{'parent': 'head:band', 'child': 'band:' || band}}, {{'parent': 'head:adj', 'child': 'adj:' || a}}, {{'parent': 'head:noun', 'child': 'noun:' || n}},
    {{'parent': 'brand:' || b, 'child': 'bt:' || b || '|' || t}}, {{'parent': 'type:' || t, 'child': 'bt:' || b || '|' || t}}, {{'parent': 'type:' || t, 'child': 'tb:' || t || '|' || band}}, {{'parent': 'band:' || band, 'child': 'tb:' || t || '|' || band}},
    {{'parent': 'band:' || band, 'child': 'size:' || s}}, {{'parent': 'adj:' || a, 'child': 'an:' || a || '|' || n}}, {{'parent': 'noun:' || n, 'child': 'an:' || a || '|' || n}},
    {{'parent': 'tb:' || t || '|' || band, 'child': 'ts:' || t || '|' || s}}, {{'parent': 'size:' || s, 'child': 'ts:' || t || '|' || s}},
    {{'parent': 'bt:' || b || '|' || t, 'child': 'part:' || p_partkey}}, {{'parent': 'ts:' || t || '|' || s, 'child': 'part:' || p_partkey}}, {{'parent': 'an:' || a || '|' || n, 'child': 'part:' || p_partkey}}]) AS x FROM p)),
e AS (SELECT {cid('parent')} AS parent, {cid('child')} AS child, row_number() OVER (PARTITION BY parent ORDER BY child)::INT AS ordinal FROM names)"""
ADDR = f""",
ad(c, addr) AS (SELECT {cid("'root:'")}, []::INT[] UNION ALL SELECT child, list_append(addr, ordinal) FROM ad JOIN e ON parent = c)"""
CLOSURE = """,
allc AS (SELECT DISTINCT unnest([parent, child]) AS c FROM e),
walk(c, a, up) AS (SELECT c, c, 0 FROM allc UNION SELECT w.c, e.parent, up + 1 FROM walk w JOIN e ON e.child = w.a),
cl AS (SELECT c, a, min(up) AS up FROM walk GROUP BY ALL)"""
POSTINGS = {
    "ord": f", po AS (SELECT DISTINCT l_orderkey AS doc_id, {cid(chr(39) + 'part:' + chr(39) + ' || l_partkey')} AS concept_id FROM lineitem)",
    "cust": f", po AS (SELECT DISTINCT o_custkey AS doc_id, {cid(chr(39) + 'part:' + chr(39) + ' || l_partkey')} AS concept_id FROM lineitem JOIN orders ON l_orderkey = o_orderkey)",
}


def drawn(n: int, size: int = 5) -> str:
    return f""",
q AS (SELECT query_id, concept_id FROM (SELECT query_id, concept_id, row_number() OVER (PARTITION BY query_id ORDER BY md5('42:' || query_id || ':' || concept_id), concept_id) AS r
      FROM (SELECT DISTINCT concept_id FROM po), (SELECT unnest(range({n})) AS query_id)) WHERE r <= {size})"""


def drawn_documents(n: int, name: str = "dq") -> str:
    return f", {name} AS (SELECT doc_id FROM (SELECT DISTINCT doc_id FROM po) ORDER BY md5('42:doc:' || doc_id), doc_id LIMIT {n})"


FIELD = """,
field AS (SELECT query_id, q.concept_id AS origin, b.c AS concept_id, min(a.up + b.up) AS dist FROM q JOIN cl a ON a.c = q.concept_id JOIN cl b ON b.a = a.a GROUP BY ALL),
met AS (SELECT query_id, doc_id, origin, po.concept_id, dist FROM field JOIN po ON po.concept_id = field.concept_id),
rel AS (SELECT query_id, doc_id, sum(dist)::DOUBLE AS dist, sum(dist) / count(*) AS mean FROM (SELECT query_id, doc_id, origin, min(dist) AS dist FROM met GROUP BY ALL) GROUP BY ALL)"""
SIMILAR = """,
dside AS (SELECT query_id, doc_id, sum(dist) / count(*) AS mean FROM (SELECT query_id, doc_id, concept_id, min(dist) AS dist FROM met GROUP BY ALL) GROUP BY ALL),
sim AS (SELECT query_id, doc_id, rel.mean + dside.mean AS dist FROM rel JOIN dside USING (query_id, doc_id))"""


def top(source: str, k: int, n: int, by: str, size: int = 5) -> str:
    """Top k by brute force. source: rel or sim; queries are drawn concepts, or documents for sim."""
    q = drawn(n, size) if source == "rel" else drawn_documents(n) + ", q AS (SELECT doc_id AS query_id, concept_id FROM po WHERE doc_id IN (SELECT doc_id FROM dq))"
    return f"""WITH RECURSIVE {CATALOG}{CLOSURE}{POSTINGS[by]}{q}{FIELD}{SIMILAR if source == 'sim' else ''}
SELECT query_id, rank::INT AS rank, doc_id, dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, doc_id) AS rank FROM {source}) WHERE rank <= {k}"""


N_PAIRS = 20
PAIRS = f"""{POSTINGS['cust']}{drawn(N_PAIRS)}{drawn_documents(N_PAIRS)},
pd AS (SELECT doc_id, row_number() OVER (ORDER BY doc_id) - 1 AS pair_id FROM dq),
pairs AS (SELECT pair_id, 'd' AS side, concept_id FROM pd JOIN po USING (doc_id) UNION ALL SELECT query_id, 'q', concept_id FROM q),
near AS (
  SELECT x.pair_id, x.side, x.concept_id, min(a.up + b.up)::INT AS dist
  FROM pairs x JOIN pairs y ON x.pair_id = y.pair_id AND x.side <> y.side JOIN cl a ON a.c = x.concept_id JOIN cl b ON b.c = y.concept_id AND a.a = b.a GROUP BY ALL),
sums AS (SELECT pair_id, side, sum(dist) AS s, count(*) AS n FROM near GROUP BY ALL)"""


def of_pairs(select: str, more: str = "") -> str:
    return f"WITH RECURSIVE {CATALOG}{CLOSURE}{PAIRS}{more} {select}"


PAIR_REL = of_pairs("SELECT pair_id, s::DOUBLE AS dist FROM sums WHERE side = 'q'")
PAIR_SIM = of_pairs("SELECT x.pair_id, x.s / x.n + y.s / y.n AS dist FROM sums x JOIN sums y ON x.pair_id = y.pair_id AND x.side = 'q' AND y.side = 'd'")
TRIE = """,
own AS (SELECT DISTINCT pair_id, addr FROM pairs JOIN ad ON ad.c = concept_id),
branch AS (SELECT pair_id, addr[1 : len(list_filter(range(1, least(len(addr), len(last)) + 1), lambda i: addr[1 : i] = last[1 : i]))] AS addr
           FROM (SELECT pair_id, addr, lag(addr) OVER (PARTITION BY pair_id ORDER BY addr) AS last FROM own) WHERE last IS NOT NULL),
places AS (SELECT pair_id, addr FROM own UNION SELECT pair_id, addr FROM branch UNION SELECT pair_id, []::INT[] FROM own),
nodes AS (SELECT pair_id, places.addr, c AS concept_id FROM places JOIN ad ON ad.addr = places.addr)"""


def trie(select: str) -> str:
    return f"WITH RECURSIVE {CATALOG}{ADDR}{CLOSURE}{PAIRS}{TRIE} {select}"


def words(table: str, key: str, text: str = "text") -> str:
    return f"SELECT DISTINCT {key} AS doc_id, token FROM (SELECT {key}, unnest(regexp_split_to_array(lower(coalesce({text}, '')), '[^a-zà-ÿ]+')) AS token FROM {table}) WHERE length(token) >= 4"


STATS = "SELECT count(DISTINCT doc_id) AS documents, count(DISTINCT concept_id) AS concepts, round(count(*) / count(DISTINCT doc_id), 9) AS mean_concepts FROM po"
DEPTHS = ", depth AS (SELECT c, min(len(addr)) AS d FROM ad GROUP BY c)"
OPEN = f"WITH RECURSIVE {CATALOG}"
SQL: dict[str, str] = {
    "onto_edges": OPEN + " SELECT parent, child, ordinal, 'is_a' AS edge_type FROM e",
    "onto_addresses": OPEN + ADDR + " SELECT c AS concept_id, array_to_string(addr, '.') AS addr FROM ad",
    "onto_depth": OPEN + ADDR + " SELECT c AS concept_id, min(len(addr))::INT AS shallow, max(len(addr))::INT AS deep FROM ad GROUP BY c",
    "onto_closure": OPEN + CLOSURE + " SELECT c AS concept_id, a AS ancestor_id, up::INT AS up FROM cl",
    "onto_stats": OPEN + ADDR + " SELECT concepts, edges, children, addresses, mean_length FROM (SELECT count(*) AS edges, round(count(*) / count(DISTINCT parent), 9) AS children FROM e), (SELECT count(DISTINCT c) AS concepts, round(count(*) / count(DISTINCT c), 9) AS addresses, round(avg(len(addr)), 9) AS mean_length FROM ad)",
    "collection_stats_ord": f"WITH {POSTINGS['ord'][2:]} {STATS}",
    "collection_stats_cust": f"WITH {POSTINGS['cust'][2:]} {STATS}",
    "collection_stats_note": f"WITH po AS (SELECT doc_id, token AS concept_id FROM ({words('documents', 'doc_id')})) {STATS}",
    "filter_depth": OPEN + ADDR + DEPTHS + f", po AS (SELECT DISTINCT l_orderkey AS doc_id, {cid(chr(39) + 'brand:' + chr(39) + ' || p_brand')} AS concept_id FROM lineitem JOIN part ON l_partkey = p_partkey UNION SELECT DISTINCT l_orderkey, {cid(chr(39) + 'part:' + chr(39) + ' || l_partkey')} FROM lineitem) SELECT doc_id, concept_id FROM po JOIN depth ON c = concept_id WHERE d >= 4",
    "filter_frequency": f"WITH {POSTINGS['ord'][2:]}, n AS (SELECT concept_id, count(*) AS n FROM po GROUP BY 1) SELECT doc_id, concept_id FROM po WHERE concept_id IN (SELECT concept_id FROM n WHERE n <= (SELECT avg(n) + stddev_pop(n) FROM n))",
    "filter_coverage": f"WITH {POSTINGS['ord'][2:]}, n AS (SELECT concept_id, count(*) AS n FROM po GROUP BY 1) SELECT count(*) AS concepts_before, count(*) FILTER (n <= m) AS concepts_after, round(count(*) FILTER (n <= m) / count(*), 9) AS share FROM n, (SELECT avg(n) + stddev_pop(n) AS m FROM n)",
    "merge_notes": f"SELECT DISTINCT substr(source, 4)::BIGINT AS doc_id, {cid(chr(39) + 'w:' + chr(39) + ' || token')} AS concept_id FROM ({words('documents', 'doc_id')}) t JOIN documents d ON d.doc_id = t.doc_id WHERE regexp_full_match(source, 'src\\d+')",
    "polarity_filter": f"SELECT DISTINCT l_orderkey AS doc_id, {cid(chr(39) + 'part:' + chr(39) + ' || l_partkey')} AS concept_id FROM lineitem WHERE l_returnflag <> 'R'",
    "annotate_notes": """WITH w AS (SELECT doc_id, i, words[i] AS word FROM (SELECT doc_id, words, unnest(range(1, len(words) + 1)) AS i FROM (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^a-zà-ÿ]+'), lambda x: x <> '') AS words FROM documents))),
        x AS (SELECT *, lag(word) OVER (PARTITION BY doc_id ORDER BY i) AS before FROM w)
        SELECT DISTINCT doc_id, word AS term FROM x WHERE length(word) >= 4 AND (before IS NULL OR before NOT IN ('no', 'not', 'nicht', 'pas', 'sin', 'kein'))""",
    "concept_distance": of_pairs("SELECT DISTINCT x.concept_id AS a, y.concept_id AS b, m.dist FROM pairs x JOIN pairs y ON x.pair_id = y.pair_id AND x.side = 'q' AND y.side = 'd', LATERAL (SELECT min(u.up + v.up)::INT AS dist FROM cl u JOIN cl v ON u.a = v.a WHERE u.c = x.concept_id AND v.c = y.concept_id) m"),
    "doc_concept_distance": of_pairs("SELECT pair_id, concept_id, dist FROM near WHERE side = 'q'"),
    "doc_query_distance": PAIR_REL,
    "doc_query_distance_norm": of_pairs("SELECT pair_id, s / n AS dist FROM sums WHERE side = 'q'"),
    "doc_doc_distance": PAIR_SIM,
    "doc_doc_weighted": of_pairs("SELECT pair_id, round(sum(m), 9) AS dist FROM (SELECT pair_id, side, sum(w * dist) / sum(w) AS m FROM (SELECT *, 1 + (concept_id % 3) AS w FROM near) GROUP BY ALL) GROUP BY ALL"),
    "pairtrie_nodes": trie("SELECT pair_id, array_to_string(addr, '.') AS addr, concept_id FROM nodes"),
    "pairtrie_edges": trie("""SELECT DISTINCT x.pair_id, arg_max(y.concept_id, len(y.addr)) AS parent, x.concept_id AS child, (len(x.addr) - max(len(y.addr)))::INT AS len
        FROM nodes x JOIN nodes y ON x.pair_id = y.pair_id AND len(y.addr) < len(x.addr) AND x.addr[1 : len(y.addr)] = y.addr GROUP BY x.pair_id, x.concept_id, x.addr"""),
    "pairtrie_relevance": PAIR_REL,
    "pairtrie_similarity": PAIR_SIM,
    "pairtrie_kernel": PAIR_SIM,
    "lift_similarity": PAIR_SIM,
    "pairwise_relevance": PAIR_REL,
    "pairwise_similarity": PAIR_SIM,
    "exhaustive_relevance": top("rel", 10, 2, "ord"),
    "exhaustive_similarity": top("sim", 10, 2, "ord"),
    "scan_relevance": top("rel", 10, 5, "ord"),
    "scan_similarity": top("sim", 10, 3, "cust"),
    "refine_similarity": top("sim", 10, 3, "cust"),
    "ta_lists": f"WITH RECURSIVE {CATALOG}{CLOSURE}{POSTINGS['ord']}{drawn(1)}{FIELD} SELECT origin AS concept_id, doc_id, dist::INT AS dist, row_number() OVER (PARTITION BY origin ORDER BY dist, doc_id)::INT AS rank FROM (SELECT origin, doc_id, min(dist) AS dist FROM met GROUP BY ALL)",
    "ta_relevance": f"WITH RECURSIVE {CATALOG}{CLOSURE}{POSTINGS['ord']}{drawn(1)}{FIELD} SELECT query_id, rank::INT AS rank, dist FROM (SELECT query_id, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, doc_id) AS rank FROM rel) WHERE rank <= 10",
    "frontier_relevance_ord": top("rel", 10, 2, "ord"),
    "frontier_relevance_cust": top("rel", 10, 2, "cust"),
    "frontier_similarity_ord": top("sim", 10, 2, "ord"),
    "frontier_similarity_cust": top("sim", 10, 1, "cust"),
    "frontier_eps0": top("rel", 10, 2, "ord"),
    "frontier_eps1": top("rel", 10, 2, "ord"),
    "frontier_capped": top("rel", 10, 2, "ord"),
    "frontier_batch": top("rel", 5, 8, "ord", 3),
    "similarity_join": f"""WITH RECURSIVE {CATALOG}{CLOSURE}{POSTINGS['ord']}, sizes AS (SELECT doc_id, count(*) AS n FROM po GROUP BY 1),
        low AS (SELECT doc_id, a, min(up) AS up FROM po JOIN cl ON c = concept_id GROUP BY ALL),
        cand AS (SELECT DISTINCT x.doc_id AS a, y.doc_id AS b FROM low x JOIN low y ON x.a = y.a AND x.doc_id < y.doc_id AND x.up + y.up <= 0),
        one AS (SELECT a, b, sum(d) / count(*) AS m FROM (SELECT cand.a, b, po.concept_id, min(cl.up + low.up) AS d FROM cand JOIN po ON po.doc_id = cand.a JOIN cl ON cl.c = po.concept_id JOIN low ON low.doc_id = b AND low.a = cl.a GROUP BY ALL) GROUP BY ALL),
        two AS (SELECT a, b, sum(d) / count(*) AS m FROM (SELECT cand.a, b, po.concept_id, min(cl.up + low.up) AS d FROM cand JOIN po ON po.doc_id = b JOIN cl ON cl.c = po.concept_id JOIN low ON low.doc_id = cand.a AND low.a = cl.a GROUP BY ALL) GROUP BY ALL)
        SELECT a, b, round(one.m + two.m, 9) AS dist FROM one JOIN two USING (a, b) WHERE one.m + two.m <= 1.5""",
    "matrix_places": """SELECT dist::INT AS dist, count(*) AS pairs FROM (
        SELECT CASE WHEN x.k = y.k THEN 0 WHEN x.nation = y.nation THEN 2 WHEN x.region = y.region THEN 4 ELSE 6 END AS dist FROM (SELECT s_suppkey AS k, s_nationkey AS nation, n_regionkey AS region FROM supplier JOIN nation ON s_nationkey = n_nationkey) x, (SELECT s_suppkey AS k, s_nationkey AS nation, n_regionkey AS region FROM supplier JOIN nation ON s_nationkey = n_nationkey) y) GROUP BY 1""",
}

# The distance queries over the whole collection: every customer is a pair, with the drawn query of number doc_id % N_PAIRS.
OF_PAIRS = ("concept_distance", "doc_concept_distance", "doc_query_distance", "doc_query_distance_norm", "doc_doc_distance", "doc_doc_weighted", "pairtrie_nodes", "pairtrie_edges", "pairtrie_relevance", "pairtrie_similarity", "pairtrie_kernel", "lift_similarity", "pairwise_relevance", "pairwise_similarity")
ALL_PAIRS = f"""{POSTINGS['cust']}{drawn(N_PAIRS)},
pairs AS (SELECT doc_id AS pair_id, 'd' AS side, concept_id FROM po UNION ALL SELECT doc_id, 'q', concept_id FROM (SELECT DISTINCT doc_id FROM po) JOIN q ON query_id = doc_id % {N_PAIRS}),
near AS ("""
SQL |= {f"{n}_all": SQL[n].replace(PAIRS[: PAIRS.index("near AS (") + len("near AS (")], ALL_PAIRS) for n in OF_PAIRS}


# Lists of one drawn query, and what the threshold algorithm reads of them.
TA_COST = f"""WITH RECURSIVE {CATALOG}{CLOSURE}{POSTINGS['ord']}{drawn(1)}{FIELD},
l AS (SELECT query_id, origin, doc_id, dist, row_number() OVER (PARTITION BY query_id, origin ORDER BY dist, doc_id) AS r FROM (SELECT query_id, origin, doc_id, min(dist) AS dist FROM met GROUP BY ALL)),
heads AS (SELECT query_id, r, sum(dist) AS head FROM l GROUP BY ALL),
docs AS (SELECT query_id, doc_id, sum(dist) AS dist, min(r) AS first FROM l GROUP BY ALL),
steps AS (SELECT query_id, head, min(r) AS r FROM heads GROUP BY ALL),
reach AS (SELECT docs.query_id, doc_id, first, min(steps.r) AS r FROM docs LEFT JOIN steps ON docs.query_id = steps.query_id AND head >= dist GROUP BY docs.query_id, doc_id, first),
settled AS (SELECT query_id, doc_id, first, greatest(first, coalesce(r, (SELECT max(r) FROM l))) AS met_at FROM reach),
stop AS (SELECT query_id, max(met_at) AS depth FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY met_at, doc_id) AS n FROM settled) WHERE n <= 10 GROUP BY 1),
size AS (SELECT query_id, count(*) AS n_q FROM q GROUP BY 1),
cost AS (SELECT query_id, depth, depth * n_q AS sorted_accesses, count(*) * (n_q - 1) AS random_accesses FROM settled JOIN stop USING (query_id) JOIN size USING (query_id) WHERE first <= depth GROUP BY query_id, depth, n_q)"""
TA_DEPTH = 10
TA_LISTS = """SELECT concept_id, doc_id, row_number() OVER (PARTITION BY concept_id ORDER BY dist, doc_id) AS r
    FROM (SELECT w.concept_id, low.doc_id, min(cl.up + low.up) AS dist FROM (SELECT DISTINCT concept_id FROM {0}) w JOIN cl ON cl.c = w.concept_id JOIN low ON low.a = cl.a GROUP BY ALL)"""
SQL |= {
    "ta_cost": TA_COST + " SELECT query_id, depth::INT AS depth, sorted_accesses::BIGINT AS sorted_accesses, random_accesses::BIGINT AS random_accesses FROM cost",
    "ta_accesses": TA_COST + " SELECT sum(sorted_accesses)::BIGINT AS sorted_accesses, sum(random_accesses)::BIGINT AS random_accesses FROM cost",
    "ta_similarity_cost": f"""WITH RECURSIVE {CATALOG}{CLOSURE}{POSTINGS['ord']}{drawn_documents(2)}, q AS (SELECT doc_id AS query_id, concept_id FROM po WHERE doc_id IN (SELECT doc_id FROM dq)),
        low AS (SELECT doc_id, a, min(up) AS up FROM po JOIN cl ON c = concept_id GROUP BY ALL),
        l AS ({TA_LISTS.format('q')}),
        asked AS (SELECT query_id, po.doc_id, po.concept_id FROM (SELECT DISTINCT query_id, doc_id FROM l JOIN q USING (concept_id) WHERE r <= {TA_DEPTH}) m JOIN po ON po.doc_id = m.doc_id),
        l2 AS ({TA_LISTS.format('asked')})
        SELECT query_id, (SELECT count(*) FROM q WHERE q.query_id = asked.query_id) * {TA_DEPTH} AS sorted_accesses, count(DISTINCT asked.doc_id) AS met, sum(r)::BIGINT AS list_reads
        FROM asked JOIN l2 ON l2.concept_id = asked.concept_id AND l2.doc_id = query_id GROUP BY query_id""",
    "exhaustive_relevance_cust": top("rel", 10, 2, "cust"),
    "exhaustive_pairtrie_cust": top("rel", 10, 2, "cust"),
    "exhaustive_pairtrie": top("sim", 10, 1, "cust"),
    "exhaustive_cust": top("sim", 100, 2, "cust"),
    "frontier_similarity_k100": top("sim", 100, 1, "cust"),
    "scan_similarity_k100": top("sim", 100, 2, "cust"),
}

# Users and what they did, on the ontology of activities.
ACTIVITY = f"""
ev AS (SELECT user_id, event_type AS t, json_extract_string(props, '$.k')::INT AS k FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL),
names AS (
  SELECT DISTINCT x.parent, x.child FROM (SELECT unnest([
    {{'parent': 'root:', 'child': 'head:type'}}, {{'parent': 'root:', 'child': 'head:k'}}, {{'parent': 'head:type', 'child': 'et:' || t}}, {{'parent': 'head:k', 'child': 'kband:' || floor(k / 10)::INT}},
    {{'parent': 'kband:' || floor(k / 10)::INT, 'child': 'k:' || k}}, {{'parent': 'et:' || t, 'child': 'act:' || t || '|' || k}}, {{'parent': 'k:' || k, 'child': 'act:' || t || '|' || k}}]) AS x FROM ev)),
e AS (SELECT {cid('parent')} AS parent, {cid('child')} AS child, row_number() OVER (PARTITION BY parent ORDER BY child)::INT AS ordinal FROM names)"""
USERS = f", po AS (SELECT DISTINCT user_id AS doc_id, {cid(chr(39) + 'act:' + chr(39) + ' || t || ' + chr(39) + '|' + chr(39) + ' || k')} AS concept_id FROM ev)"
USER_DISTANCE = f"WITH RECURSIVE {ACTIVITY}{CLOSURE}{USERS}{drawn(1, 3)}{FIELD} SELECT doc_id AS user_id, sum(dist)::BIGINT AS dist FROM (SELECT doc_id, origin, min(dist) AS dist FROM met GROUP BY ALL) GROUP BY 1"
SQL["radix_dag"] = f"""WITH RECURSIVE {ACTIVITY}{ADDR}{USERS},
own AS (SELECT DISTINCT doc_id, addr FROM po JOIN ad ON ad.c = concept_id),
branch AS (SELECT doc_id, addr[1 : len(list_filter(range(1, least(len(addr), len(last)) + 1), lambda i: addr[1 : i] = last[1 : i]))] AS addr
           FROM (SELECT doc_id, addr, lag(addr) OVER (PARTITION BY doc_id ORDER BY addr) AS last FROM own) WHERE last IS NOT NULL),
places AS (SELECT doc_id, addr FROM own UNION SELECT doc_id, addr FROM branch UNION SELECT doc_id, []::INT[] FROM own),
nodes AS (SELECT doc_id, places.addr, c AS concept_id FROM places JOIN ad ON ad.addr = places.addr)
SELECT DISTINCT x.doc_id, arg_max(y.concept_id, len(y.addr)) AS parent, x.concept_id AS child, (len(x.addr) - max(len(y.addr)))::INT AS len
FROM nodes x JOIN nodes y ON x.doc_id = y.doc_id AND len(y.addr) < len(x.addr) AND x.addr[1 : len(y.addr)] = y.addr GROUP BY x.doc_id, x.concept_id, x.addr"""

# Fixed values of the phrase query: short words of the given texts stand for phrases that negate, abbreviations and terms.
PHRASE_NEGATORS, PHRASE_SCOPE, PHRASE_ABBREVIATIONS, PHRASE_TERMS = ("of the", "que", "nicht"), 2, {"an": "and then", "re": "reentry"}, ("is the", "and then", "the and")
SQL["annotate_phrases"] = f"""WITH raw AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^a-zà-ÿ]+'), lambda x: x <> '') AS w FROM documents),
w AS (SELECT doc_id, flatten(list_transform(w, lambda x: CASE x WHEN 'an' THEN ['and', 'then'] WHEN 're' THEN ['reentry'] ELSE [x] END)) AS w FROM raw),
each AS (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM w),
ends AS (SELECT doc_id, i FROM each WHERE w[i] IN ('que', 'nicht') OR (i > 1 AND w[i] = 'the' AND w[i - 1] = 'of')),
negated AS (SELECT DISTINCT doc_id, i + d AS i FROM ends, (SELECT unnest([1, 2]) AS d)),
free AS (SELECT doc_id, w, i FROM each ANTI JOIN negated USING (doc_id, i))
SELECT DISTINCT doc_id, term FROM (SELECT doc_id, unnest([w[i], w[i] || ' ' || w[i + 1]]) AS term FROM free) WHERE term IN ('is the', 'and then', 'the and') OR (length(term) >= 4 AND term NOT LIKE '% %' AND term IN (SELECT token FROM ({words('documents', 'doc_id')})))"""
