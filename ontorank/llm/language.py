"""Language ID (operator 2): unigram pieces, summed over every segmentation.

Each language has a probability for every piece of a fixed public vocabulary. A word's likelihood is the sum, over all ways
to cut it into pieces, of the product of their probabilities (the forward algorithm); a text's is the product over its words.
Piece probabilities are fitted by expectation-maximisation on word counts of a bounded sample of labelled documents: all
words of it (those of more than LONG letters in parts of so many), by all pieces of the vocabulary.

Words are runs of letters, lower-cased, with a word mark in front. Different words of a batch are scored once, all together,
one position at a time; mass is rescaled as it goes, so words of any length are scored whole.

The prediction is the language of the largest likelihood of the whole text. Its score doesn't grow with the text's length:
it is the language's share of the likelihood that the geometric mean of the text's words has, all languages likely alike.

Defined cases: null texts and texts without letters are `und` with score 0; a tie goes to the language that sorts first;
without labelled rows every text is `und`; repeated rows give repeated rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.llm.common import give_back, held_out, map_arrow, slices, table

MARK = "▁"
#: Documents that the model is fitted on, at most: those of smallest hash.
FIT_DOCS = 3000
#: Words of more letters are scored one by one, and fitted in parts of so many.
LONG = 256
#: Probability of a character that no piece covers.
UNKNOWN = 1e-7
BASE = np.uint64(0x9E3779B97F4A7C15)
#: Any large odd number whose bits are mixed.
MIX = np.uint64(0xD6E8FEB86659FD93)


@dataclass
class Model:
    """What executors are sent is `plain`: arrays and names, which need no class of this package to be read."""

    languages: list[str]
    keys: np.ndarray  # hashes of the pieces
    prob: np.ndarray  # a row for each piece, in the order of keys, and a last one of zeros; a column for each language
    prior: np.ndarray
    longest: int  # characters of the longest piece

    def __post_init__(self):
        self.find = finder(self.keys)

    @property
    def plain(self) -> tuple:
        return self.languages, self.keys, self.prob, self.prior, self.longest


def mixed(h: np.ndarray) -> np.ndarray:
    """Spreads the hashes: as they are, a piece's last characters reach no high bit, and its first ones few of the low."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(32))) * MIX
    return h ^ (h >> np.uint64(29))


def finder(keys: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """Hashes to their numbers among keys (len(keys): not there): two direct tables, as large as it takes to hold every key in one of them."""
    bits, number, spread = max(8, (8 * len(keys)).bit_length()), np.arange(len(keys), dtype=np.int32), mixed(keys)
    while True:
        shift, mask = np.uint64(64 - bits), np.uint64((1 << bits) - 1)
        high, low = np.full(1 << bits, len(keys), np.int32), np.full(1 << bits, len(keys), np.int32)
        high[spread >> shift] = number
        rest = number[high[spread >> shift] != number]
        low[spread[rest] & mask] = rest
        if (low[spread[rest] & mask] == rest).all():
            break
        bits += 1
    held = np.append(keys, np.uint64(0))

    def find(h: np.ndarray) -> np.ndarray:
        m = mixed(h)
        at = high[m >> shift]
        miss = np.flatnonzero(held[at] != h)
        if len(miss):
            other = low[m[miss] & mask]
            at[miss] = np.where(held[other] == h[miss], other, len(keys))
        return at

    return find


def words_of(texts: pa.Array) -> tuple[np.ndarray, pa.Array, np.ndarray]:
    """For each word its row and its number among the different words, and those words."""
    lists = pc.split_pattern_regex(pc.utf8_lower(pc.fill_null(texts, "")), pattern=r"[^\pL\pM]+")
    rows = pc.list_parent_indices(lists).to_numpy(zero_copy_only=False)
    coded = lists.flatten().dictionary_encode()
    number = coded.indices.to_numpy(zero_copy_only=False)
    lettered = pc.match_substring_regex(coded.dictionary, r"\pL").to_numpy(zero_copy_only=False).astype(bool)
    keep = lettered[number] if len(number) else np.zeros(0, bool)
    renumber = np.cumsum(lettered) - 1
    return rows[keep], coded.dictionary.filter(pa.array(lettered)), renumber[number[keep]] if len(number) else number


def by_length(words: pa.Array, most_cells: int = 1 << 19) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Numbers of words of like length, and their characters (mark in front) as a matrix with zeros behind."""
    size = pc.utf8_length(words).to_numpy(zero_copy_only=False).astype(np.int64)
    order = np.argsort(size, kind="stable")
    at = 0
    while at < len(order):
        end = min(len(order), at + max(1, most_cells // (int(size[order[at]]) + 4)))
        end = at + int(np.searchsorted(size[order[at:end]], size[order[at]] * 5 // 4 + 2, side="right"))
        end = max(at + 1, end)
        rows = order[at:end]
        longest = int(size[rows[-1]])
        text = words.take(pa.array(rows))
        grid = np.zeros((len(rows), longest + 1), np.uint32)
        grid[:, 0] = ord(MARK)
        flat = np.frombuffer("".join(text.to_pylist()).encode("utf-32-le", "surrogatepass"), np.uint32)
        sizes = size[rows]
        grid[:, 1:][np.arange(longest) < sizes[:, None]] = flat
        yield rows, grid
        at = end


def piece_hash(piece: str) -> int:
    h = 0
    for c in piece:
        h = (h * int(BASE) + ord(c) + 1) & 0xFFFFFFFFFFFFFFFF
    return h


def spans(grid: np.ndarray, model: Model, end: int) -> list[np.ndarray]:
    """Piece numbers (len(keys): none) of the substrings that end at `end`, by length from 1."""
    found, h, power = [], np.zeros(len(grid), np.uint64), np.uint64(1)
    with np.errstate(over="ignore"):
        for k in range(1, min(model.longest, end) + 1):
            h = h + (grid[:, end - k].astype(np.uint64) + np.uint64(1)) * power
            power = power * BASE
            found.append(model.find(h))
    return found


def steps_to(grid: np.ndarray, model: Model, end: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """By length from 1: rows in which a step of so many characters ends at `end`, its piece and its probability by language.

    A single character without a piece is a step of the least probability, piece len(keys). Rows that end before have none.
    """
    alive, found = grid[:, end - 1] > 0, []
    for k, ids in enumerate(spans(grid, model, end), 1):
        some = np.flatnonzero(alive if k == 1 else ids < len(model.keys))  # a piece holds no zero
        p = model.prob[ids[some]]
        if k == 1:
            p[ids[some] == len(model.keys)] = UNKNOWN
        found.append((some, ids[some], p))
    return found


def log_likelihood(words: pa.Array, model: Model) -> np.ndarray:
    """A row for each word, a column for each language."""
    n_lang = len(model.languages)
    out = np.zeros((len(words), n_lang))
    size = pc.utf8_length(words).to_numpy(zero_copy_only=False)
    short = np.flatnonzero(size <= LONG)
    for i in np.flatnonzero(size > LONG):
        out[i] = log_likelihood_of_run(words[int(i)].as_py(), model)
    for rows, grid in by_length(words.take(pa.array(short))):
        n, width = grid.shape
        scale = np.zeros((n, n_lang))
        recent = [np.ones((n, n_lang))]  # forward mass at the last places
        for end in range(1, width + 1):
            mass = np.zeros((n, n_lang))
            for k, (some, _, p) in enumerate(steps_to(grid, model, end), 1):
                mass[some] += recent[-k][some] * p
            alive = grid[:, end - 1, None] > 0
            top = np.where(alive, np.maximum(mass, 1e-300), 1.0)
            # the mass at the end of this place becomes 1: earlier places shrink alike
            scale += np.log(top)
            recent = [r / top for r in recent[-model.longest + 1 :]] + [np.where(alive, 1.0, recent[-1])]
        out[short[rows]] = scale
    return out


def log_likelihood_of_run(word: str, model: Model, part: int = 1 << 16) -> np.ndarray:
    """The same for one long word: pieces are looked up for a part of its places at once, and one pass adds up their mass."""
    n_lang, none = len(model.languages), len(model.keys)
    code = np.frombuffer((MARK + word).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
    scale, recent = np.zeros(n_lang), [np.ones(n_lang)]
    for begin in range(0, len(code), part):
        end = min(begin + part, len(code))
        h, power, met = np.zeros(end - begin, np.uint64), np.uint64(1), []
        with np.errstate(over="ignore"):
            for k in range(1, min(model.longest, end) + 1):
                first = max(begin, k - 1)  # places before have fewer characters behind them
                h[first - begin :] += code[first - k + 1 : end - k + 1] * power
                power = power * BASE
                ids = model.find(h[first - begin :])
                at = np.arange(len(ids)) if k == 1 else np.flatnonzero(ids < none)
                met.append((at + first, np.full(len(at), k), ids[at]))
        place, size, ids = (np.concatenate(x) for x in zip(*met))
        order = np.argsort(place, kind="stable")
        prob = model.prob[ids[order]]
        prob[ids[order] == none] = UNKNOWN
        size = size[order].tolist()
        edge = np.searchsorted(place[order], np.arange(begin, end + 1)).tolist()
        for a, b in zip(edge, edge[1:]):
            mass = recent[-1] * prob[a]  # the single character comes first
            for i in range(a + 1, b):
                mass = mass + recent[-size[i]] * prob[i]
            top = np.maximum(mass, 1e-300)
            scale += np.log(top)
            recent = [r / top for r in recent[-model.longest + 1 :]] + [np.ones(n_lang)]
    return scale


def expected(words: pa.Array, weight: np.ndarray, model: Model) -> np.ndarray:
    """How often each piece is used, by language, over all segmentations of the words (weight: a row for each word): forward and backward in logarithms."""
    n_lang, none = len(model.languages), len(model.keys)
    seen = np.zeros((none + 1, n_lang))
    for rows, grid in by_length(words, (1 << 19) // max(4, n_lang)):
        n, width = grid.shape
        steps = [steps_to(grid, model, e) for e in range(1, width + 1)]
        forward, backward = np.zeros((width + 1, n, n_lang)), np.zeros((width + 1, n, n_lang))
        for e in range(1, width + 1):
            mass = np.zeros((n, n_lang))
            for k, (some, _, p) in enumerate(steps[e - 1], 1):
                mass[some] += p if k == 1 else np.exp(forward[e - k][some] - forward[e - 1][some]) * p
            forward[e] = forward[e - 1] + np.where(grid[:, e - 1, None] > 0, np.log(np.maximum(mass, 1e-300)), 0.0)
        for s in range(width - 1, -1, -1):
            mass = np.zeros((n, n_lang))
            for k in range(1, min(model.longest, width - s) + 1):
                some, _, p = steps[s + k - 1][k - 1]
                mass[some] += p if k == 1 else np.exp(backward[s + k][some] - backward[s + 1][some]) * p
            backward[s] = backward[s + 1] + np.where(grid[:, s, None] > 0, np.log(np.maximum(mass, 1e-300)), 0.0)
        use = weight[rows]
        for e in range(1, width + 1):
            for k, (some, ids, p) in enumerate(steps[e - 1], 1):
                share = np.exp(forward[e - k][some] + backward[e][some] - forward[width][some]) * p * use[some]
                for x in range(n_lang):
                    np.add.at(seen[:, x], ids, share[:, x])
    return seen[:-1]


def fit(counts: dict[str, dict[str, int]], pieces: list[str], rounds: int = 3) -> Model:
    """counts: of words, by language. All words count, and all pieces may be used."""
    languages = sorted(counts)
    words = sorted({w for c in counts.values() for w in c})
    weight = np.array([[counts[x].get(w, 0) for x in languages] for w in words], float).reshape(len(words), len(languages))
    pieces = sorted({p.lower() for p in pieces if p})
    keys = np.unique(np.array([piece_hash(p) for p in pieces], np.uint64))
    prob = np.full((len(keys) + 1, len(languages)), 1.0 / max(1, len(keys)))
    # long pieces start likelier than products of short ones
    prob[-1] = 0
    tokens = weight.sum(0)
    model = Model(languages, keys, prob, (tokens + 1) / (tokens + 1).sum() if len(languages) else tokens, max(map(len, pieces), default=1))
    if languages:
        array = pa.array(words, pa.string())
        for _ in range(rounds):
            seen = expected(array, weight, model)
            model.prob = np.vstack([(seen + 0.01) / (seen.sum(0, keepdims=True) + 0.01 * len(keys)), np.zeros((1, len(languages)))])
    return model


def word_counts(docs: DataFrame, most: int) -> dict[str, dict[str, int]]:
    """Of at most `most` labelled documents that may be learned from (docs: doc_id, text, lang)."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = known.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    sample = known.join(F.broadcast(chosen), "doc_id", "left_semi").select("lang", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            for b in slices(big, "text"):
                rows, words, number = words_of(b.column("text"))
                lang = b.column("lang").dictionary_encode()
                code = lang.indices.to_numpy(zero_copy_only=False).astype(np.int64)
                if len(words) and pc.max(pc.utf8_length(words)).as_py() > LONG:
                    cut = [[w[i : i + LONG] for i in range(0, len(w), LONG)] for w in words.to_pylist()]
                    many = np.array([len(c) for c in cut])
                    rows, inner = np.repeat(rows, many[number]), np.concatenate([np.arange(n) for n in many[number]])
                    number = np.repeat((np.cumsum(many) - many)[number], many[number]) + inner
                    words = pa.array([p for c in cut for p in c], pa.string())
                pair, n = np.unique(code[rows] * max(1, len(words)) + number, return_counts=True)
                yield pa.RecordBatch.from_arrays([lang.dictionary.take(pa.array(pair // max(1, len(words)))), words.take(pa.array(pair % max(1, len(words)))), pa.array(n, pa.int64())], ["lang", "word", "n"])

    # bounded by the sample
    rows = map_arrow(sample, run, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n")).toArrow()
    found: dict[str, dict[str, int]] = {}
    for batch in rows.to_batches(max_chunksize=50_000):
        for lang, word, n in zip(*(batch.column(i).to_pylist() for i in range(3))):
            found.setdefault(lang, {})[word] = n
    return found


def vocabulary(model_path: str) -> list[str]:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
    return [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]


def predicted(texts: pa.Array, model: Model) -> tuple[list[str], np.ndarray]:
    """Language and score of each text."""
    n = len(texts)
    rows, words, number = words_of(texts)
    if not model.languages:
        return ["und"] * n, np.zeros(n)
    own = np.zeros((n, len(model.languages)))
    count = np.bincount(rows, minlength=n)
    each = log_likelihood(words, model)
    for x in range(len(model.languages)):
        own[:, x] = np.bincount(rows, each[number, x], n)
    best = (own + np.log(model.prior)).argmax(1)
    mean = own / np.maximum(count, 1)[:, None]
    odds = np.exp(mean - mean[np.arange(n), best][:, None])
    return [model.languages[i] if c else "und" for i, c in zip(best, count)], np.where(count > 0, 1 / odds.sum(1), 0.0)


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, lang_pred, score of each row of docs (doc_id, text). The model's size is fixed by the vocabulary."""
    sent = docs.sparkSession.sparkContext.broadcast(model.plain)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Model(*sent.value)
        for big in batches:
            for b in slices(big, "text", 6 << 20):
                pred, score = predicted(b.column("text"), model)
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return map_arrow(docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out")), run, f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def with_language(docs: DataFrame, model: Model, wanted: tuple[str, ...] | None = None, least: float = 0.5) -> DataFrame:
    """The rows of docs, with all columns, whose text is in a wanted language (any learned one by default) by a score of `least` or more.

    Only the text decides: a row without a language tag or with a wrong one is judged like any other. Texts that are null or
    have no letters go. Nothing is shuffled.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model.plain)
    among = None if wanted is None else frozenset(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Model(*sent.value)
        for big in batches:
            for b in slices(big, "text", 6 << 20):
                pred, score = predicted(b.column("text"), model)
                yield b.filter(pa.array([(p != "und" if among is None else p in among) and s >= least for p, s in zip(pred, score)], pa.bool_()))

    return map_arrow(docs, run, docs.schema)


def fit_on(docs: DataFrame, most: int = FIT_DOCS) -> Model:
    from ontorank import _tokenizer_assets

    model = fit(word_counts(docs, most), vocabulary(_tokenizer_assets.path("piece_bpe_32k.model")))
    give_back()
    return model


def op2_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    return identify(docs, fit_on(docs))
