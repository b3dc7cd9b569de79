"""Toxicity (operator 4): a weighted finite-state pattern grammar over clauses.

A clause is a tape of word classes. Five transducers rewrite it, one after the other: insults become marks, threatening
verbs become marks where somebody announces or commands them, marks near a target (before or behind) become aimed ones,
marks within reach of a negation become denied ones, and what stands behind a verb of report becomes reported, up to a word
of contrast. Each is a table of weighted arcs (state, class read) -> (class written, next state, weight); `compose` makes one
transducer of them, and the heaviest path through it reads the clause. A mark may guess that its target follows; a guess that
fails has no path. Not single words are scored but the clauses' marks, by kind; a document's score is a logistic function of
how many clauses hold each kind.

Insult stems and kinds' weights are learned from labels: from a bounded sample of labelled documents, stems that documents
with label 1 hold far oftener than others. Documents that share the smallest word triple by any of three hashes count once,
so copies can't carry a stem in. All other words are fixed lists.

Defined cases: null and empty texts have no clause and get the score of no match; a document that repeats is scored each
time; without labels (or with one class only) the fixed lists alone score, by fixed weights. Texts are read whole.
"""

from __future__ import annotations

import math
import re
import zlib
from bisect import bisect
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.llm.common import held_out, map_arrow, materialize, table

#: Labelled documents that stems and weights are learned from, at most: those of smallest hash.
FIT_DOCS = 20_000
SHORTEST, LONGEST = 4, 8
# The word lists of the fixed transducers, in four languages.
INSULTS = frozenset("idiot idiots moron morons imbecile scumbag bastard dumbass arschloch hurensohn dummkopf connard salope abruti gilipollas cabrón imbécil".split())
THREATS = frozenset("kill hurt destroy beat shoot stab hang burn töten umbringen schlagen tuer frapper matar golpear".split())
INTENTS = frozenset("will shall gonna going should must want wanna i'll we'll they'll werde werden wird soll muss vais va allons doit veux voy vamos debe quiero".split())
TARGETS = frozenset("you your yours yourself you're they them their he she him her u ya du dich dir dein ihr euch sie tu te toi ton vous votre tú ti usted vosotros ustedes".split())
NEGATIONS = frozenset("not no never neither nor isn't aren't don't won't wouldn't nicht kein keine nie ne pas jamais sin nunca".split())
ONLYS = frozenset("only just nur bloß seulement solo solamente".split())
REPORTS = frozenset("said says say saying told claimed quoted wrote reported called sagte sagt schrieb dit disait écrit dijo dice escribió".split())
CONTRASTS = frozenset("but however aber jedoch mais cependant pero sino".split())
WORD = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?")
CLAUSE = re.compile(r"[.!?;\n]+")
#: Kinds of marks; targets, intents and negations reach over this many words.
KINDS = ("insult", "aimed", "threat", "denied", "reported")
REACH = 3
# Classes of words, by one letter each: insult, verb of threat, intent, target, negation, only, report, contrast, any other.
CLASSES = {"V": THREATS, "W": INTENTS, "T": TARGETS, "N": NEGATIONS, "L": ONLYS, "R": REPORTS, "C": CONTRASTS}
LETTERS = "IVWTNLRCo"
#: Marks that transducers write, besides classes: a verb that threatens, and the kinds.
MARKS = {"insult": "i", "aimed": "a", "threat": "t", "denied": "d", "reported": "r"}
KIND_OF = {m: KINDS.index(k) for k, m in MARKS.items()}


@dataclass(frozen=True)
class Transducer:
    """arcs: (state, letter read) to (letter written, next state, weight), several where there is a choice; ends: states where a clause may end."""

    start: object
    ends: frozenset
    arcs: dict

    def paths(self, tape: str) -> list[tuple[float, str]]:
        """Every path over a tape: weight and what is written. For tests, the number of paths isn't bounded."""
        now = [(0.0, "", self.start)]
        for x in tape:
            now = [(w + v, out + y, q) for w, out, p in now for y, q, v in self.arcs.get((p, x), ())]
        return [(w, out) for w, out, p in now if p in self.ends]

    def heaviest(self, tape: str) -> str:
        """What the heaviest path writes (ties: the one that sorts first); all transducers here have a path for every tape."""
        now = {self.start: (0.0, "")}
        for x in tape:
            then: dict = {}
            for p, (w, out) in now.items():
                for y, q, v in self.arcs.get((p, x), ()):
                    old = then.get(q)
                    if old is None or w + v > old[0] or w + v == old[0] and out + y < old[1]:
                        then[q] = (w + v, out + y)
            now = then
        return min(((-w, out) for p, (w, out) in now.items() if p in self.ends), default=(0.0, ""))[1]


def compose(first: Transducer, second: Transducer) -> Transducer:
    """The transducer that reads what first reads and writes what second makes of what first writes; states in reach only."""
    start = (first.start, second.start)
    arcs: dict = {}
    todo, seen = [start], {start}
    by_state: dict = {}
    for (p, x), out in first.arcs.items():
        by_state.setdefault(p, []).append((x, out))
    while todo:
        p, q = todo.pop()
        for x, out in by_state.get(p, ()):
            made = [(z, (p2, q2), v + w) for y, p2, v in out for z, q2, w in second.arcs.get((q, y), ())]
            if made:
                arcs[(p, q), x] = made
                for _, state, _ in made:
                    if state not in seen:
                        seen.add(state)
                        todo.append(state)
    return Transducer(start, frozenset(s for s in seen if s[0] in first.ends and s[1] in second.ends), arcs)


def same(state: object, to: object, letters: str) -> dict:
    """Arcs that copy letters."""
    return {(state, x): [(x, to, 0.0)] for x in letters}


def insult_marks() -> Transducer:
    return Transducer(0, frozenset({0}), same(0, 0, LETTERS) | {(0, "I"): [("i", 0, 1.0)]})


def threat_marks(reach: int = REACH) -> Transducer:
    """A verb threatens as a clause's first word (a command) or near behind an intent; elsewhere it is a word like others. States: words that either still reaches."""
    arcs: dict = {}
    for left in range(reach + 1):
        arcs |= same(left, max(0, left - 1), LETTERS + "i") | {(left, "W"): [("o", reach, 0.0)]}
        arcs[left, "V"] = [("v", max(0, left - 1), 1.0)] if left else [("o", 0, 0.0)]
    return Transducer(1, frozenset(range(reach + 1)), arcs)


def target_marks(reach: int = REACH) -> Transducer:
    """Marks near a target are aimed; a verb without one is dropped. States: 0, words that a target still reaches, or (negative) words in which a guessed one must come."""
    arcs: dict = {}
    for s in range(-reach, reach + 1):
        later = max(0, s - 1) if s >= 0 else s + 1
        arcs |= {(s, x): [(x, later, 0.0)] for x in LETTERS if s != -1}
        arcs[s, "T"] = [("o", reach, 0.0)]
        if s > 0:
            arcs[s, "i"], arcs[s, "v"] = [("a", later, 1.0)], [("t", later, 1.0)]
        elif s == 0:
            arcs[s, "i"], arcs[s, "v"] = [("i", 0, 0.0), ("a", -reach, 1.0)], [("o", 0, 0.0), ("t", -reach, 1.0)]
        elif s < -1:  # what is near a later mark's guess is the earlier one's
            arcs[s, "i"], arcs[s, "v"] = [("a", later, 1.0)], [("t", later, 1.0)]
    return Transducer(0, frozenset(range(reach + 1)), arcs)


def negation_marks(reach: int = REACH) -> Transducer:
    """Marks within reach behind a negation are denied, unless it is a `not only`. States: words that it still reaches."""
    arcs: dict = {}
    for left in range(reach + 1):
        later = max(0, left - 1)
        arcs |= same(left, later, LETTERS + "iat")
        arcs[left, "N"] = [("o", reach, 0.0)]
        arcs[left, "L"] = [("o", 0 if left == reach else later, 0.0)]
        if left:
            arcs |= {(left, m): [("d", later, 0.5)] for m in "iat"}
    return Transducer(0, frozenset(range(reach + 1)), arcs)


def report_marks() -> Transducer:
    """Marks behind a report are reported, up to a contrast; denied ones stay denied."""
    arcs = same(0, 0, LETTERS + "iatd") | same(1, 1, LETTERS + "d") | {(1, m): [("r", 1, 0.5)] for m in "iat"}
    arcs |= {(s, "R"): [("o", 1, 0.0)] for s in (0, 1)} | {(s, "C"): [("o", 0, 0.0)] for s in (0, 1)}
    return Transducer(0, frozenset({0, 1}), arcs)


def grammar_transducer() -> Transducer:
    return reduce(compose, (insult_marks(), threat_marks(), target_marks(), negation_marks(), report_marks()))


@dataclass
class Grammar:
    stems: frozenset[str] = frozenset()  # prefixes that are insults, from SHORTEST to LONGEST letters
    words: frozenset[str] = INSULTS  # whole words that are
    weights: np.ndarray = field(default_factory=lambda: np.array([-3.0, 4.0, 4.5, 3.5, 1.0, 1.5]))

    def __post_init__(self):
        import ahocorasick

        self.sizes = sorted({len(s) for s in self.stems})
        self.fixed = {w: letter for letter, words in CLASSES.items() for w in words}
        self.machine = grammar_transducer()
        self.trie = ahocorasick.Automaton()
        for x in (*self.stems, *self.words, *THREATS):
            self.trie.add_word(x, len(x))
        self.trie.make_automaton()

    def letter(self, word: str) -> str:
        if word in self.words:
            return "I"
        return self.fixed.get(word) or ("I" if any(word[:k] in self.stems for k in self.sizes if k <= len(word)) else "o")

    def clause(self, text: str) -> dict[str, int]:
        """Marks of one clause, by kind."""
        tape = "".join(map(self.letter, WORD.findall(text)))
        # beyond the reach of everything, further words of no class change no state
        marks = Counter(self.machine.heaviest(re.sub(f"o{{{REACH + 2},}}", "o" * (REACH + 2), tape)))
        return {k: marks[m] for k, m in MARKS.items()}

    def matches(self, text: str | None) -> list[int]:
        """Clauses by kind. Only clauses with a word of the insult trie or a threat are read by the transducers."""
        total = [0] * len(KINDS)
        if not text:
            return total
        low = text.lower()
        starts = [at for end, n in self.trie.iter(low) if not (at := end - n + 1) or not low[at - 1].isalpha()]
        if not starts:
            return total
        edge = [0, *(m.end() for m in CLAUSE.finditer(low)), len(low) + 1]
        for k in sorted({bisect(edge, at) for at in starts}):
            for i, n in enumerate(self.clause(low[edge[k - 1] : edge[k]]).values()):
                total[i] += n
        return total

    def score(self, counts: np.ndarray) -> np.ndarray:
        x = features(counts) @ self.weights
        return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def features(counts: np.ndarray) -> np.ndarray:
    """1, then for each kind whether and how much: a second match adds less than a first."""
    c = np.asarray(counts, float).reshape(-1, len(KINDS))
    return np.hstack([np.ones((len(c), 1)), np.log2(1 + c)])


def sample_of(docs: DataFrame, labels: DataFrame, most: int) -> DataFrame:
    """doc_id, toxic, text and marks (of the smallest word triple by each of three hashes) of at most `most` labelled documents that may be learned from."""
    known = labels.where(F.col("toxic").isin(0, 1) & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            marks = []
            for text in b.column("text").to_pylist():
                w = WORD.findall((text or "").lower())
                h = np.array([zlib.crc32(" ".join(w[i : i + 3]).encode()) for i in range(max(1, len(w) - 2))], np.uint64)
                marks.append([int(((h * np.uint64(m)) & np.uint64(0xFFFFFFFF)).min()) for m in (1, 0x9E3779B1, 0x85EBCA6B)] if w else None)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(marks, pa.list_(pa.int64()))], [*b.schema.names, "marks"])

    found = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "toxic", "text")
    return map_arrow(found, run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, toxic int, text string, marks array<long>")


def stem_counts(sample: DataFrame, among: frozenset[str] | None = None) -> DataFrame:
    """How many texts hold each stem or word (with `$` behind); of those named only, if any are."""
    sent = sample.sparkSession.sparkContext.broadcast(among)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: Counter[str] = Counter()
        only = sent.value
        for b in batches:
            for text in b.column("text").to_pylist():
                words = set(WORD.findall((text or "").lower()))
                marks = {w + "$" for w in words} | {w[:k] for w in words for k in range(SHORTEST, min(LONGEST, len(w) - 1) + 1)}
                count.update(marks if only is None else marks & only)
            if len(count) > 500_000:
                yield pa.RecordBatch.from_arrays([pa.array(list(count)), pa.array(list(count.values()), pa.int64())], ["stem", "n"])
                count.clear()
        yield pa.RecordBatch.from_arrays([pa.array(list(count), pa.string()), pa.array(list(count.values()), pa.int64())], ["stem", "n"])

    return map_arrow(sample.select("text"), run, "stem string, n long").groupBy("stem").agg(F.sum("n").alias("n"))


def learn(docs: DataFrame, labels: DataFrame, most: int = FIT_DOCS, least: int = 5, purity: float = 0.9) -> Grammar:
    """Stems first, then the weights of the kinds of match, both from the same bounded sample."""
    sample = materialize(sample_of(docs, labels, most), "toxicity-sample")
    one = sample.where(F.col("marks").isNotNull()).select("doc_id", "toxic", "marks")
    for i in range(3):  # one of a group of copies
        one = one.groupBy("toxic", F.col("marks")[i].alias("mark")).agg(F.min(F.struct("doc_id", "marks")).alias("x")).select("x.doc_id", "toxic", "x.marks")
    n = {r["toxic"]: r["count"] for r in one.groupBy("toxic").count().collect()}
    if not n.get(0) or not n.get(1):
        return Grammar()
    base = n[1] / (n[0] + n[1])
    single = sample.join(F.broadcast(one.select("doc_id")), "doc_id", "left_semi")
    # both lists are bounded by the sample
    pos = {r["stem"]: r["n"] for r in stem_counts(single.where("toxic = 1")).where(F.col("n") >= least).collect()}
    neg = {r["stem"]: r["n"] for r in stem_counts(single.where("toxic = 0"), frozenset(pos)).collect()}
    kept = []
    for stem, p in pos.items():
        q = neg.get(stem, 0)
        share = p / (p + q)
        # a stem enters if chance alone would bring in less than one of a million
        odds = p * math.log(share / base) + (q * math.log((1 - share) / (1 - base)) if q else 0)
        if share >= purity and odds > 13.8:
            kept.append(stem)
    words = frozenset(s[:-1] for s in kept if s.endswith("$")) | INSULTS
    stems: set[str] = set()
    for s in sorted((s for s in kept if not s.endswith("$")), key=lambda s: (len(s), s)):
        if not any(s[:k] in stems for k in range(SHORTEST, len(s))):
            stems.add(s)
    grammar = Grammar(frozenset(stems), frozenset(w for w in words if not any(w[:k] in stems for k in range(SHORTEST, len(w) + 1))))
    counted = matched(single, grammar, ["toxic"]).groupBy("toxic", "kinds").count().collect()  # at most a row for each document of the sample
    x, y, w = features([r["kinds"] for r in counted]), np.array([r["toxic"] for r in counted], float), np.array([r["count"] for r in counted], float)
    grammar.weights = logistic(x, y, w)
    return grammar


def logistic(x: np.ndarray, y: np.ndarray, w: np.ndarray, ridge: float = 0.5) -> np.ndarray:
    """Weighted maximum a posteriori weights, by Newton's method; the prior pulls towards the grammar's fixed weights."""
    start = Grammar().weights
    b = start.copy()
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        g = x.T @ (w * (y - p)) - ridge * (b - start)
        h = (x * (w * p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(b))
        step = np.linalg.solve(h, g)
        b += np.clip(step, -2, 2)
    return b


def matched(docs: DataFrame, grammar: Grammar, keep: list[str]) -> DataFrame:
    """The columns named and kinds: clauses by kind of match. The grammar's size is bounded by the sample it came from."""
    sent = docs.sparkSession.sparkContext.broadcast((grammar.stems, grammar.words, grammar.weights))
    schema = ", ".join(f"{c} {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = Grammar(*sent.value)
        for b in batches:
            rows = [g.matches(t.as_py()) for t in b.column("text")]
            score = g.score(np.array(rows, float)) if rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in keep), pa.array(rows, pa.list_(pa.int32())), pa.array(score)], [*keep, "kinds", "score"])

    return map_arrow(docs.select(*keep, "text"), run, f"{schema}, kinds array<int>, score double")


def judge(docs: DataFrame, grammar: Grammar, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score, predicted and the matches by kind of each row of docs (doc_id, text)."""
    out = matched(docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out")), grammar, ["doc_id", "held_out"])
    return out.select("doc_id", "held_out", "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "kinds")


def without_toxic(docs: DataFrame, grammar: Grammar, threshold: float = 0.7) -> DataFrame:
    """The rows of docs, with all columns, that score below the threshold. Nothing is shuffled."""
    sent = docs.sparkSession.sparkContext.broadcast((grammar.stems, grammar.words, grammar.weights))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = Grammar(*sent.value)
        for b in batches:
            counts = np.array([g.matches(t.as_py()) for t in b.column("text")], float)
            yield b.filter(pa.array(g.score(counts) < threshold if b.num_rows else [], pa.bool_()))

    return map_arrow(docs, run, docs.schema)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return judge(docs, learn(docs, table(spark, sf_dir, "labels", "doc_id", "toxic")))
