"""Token counts (operator 1): byte-pair merging with a heap and a linked list.

A text's symbols are its characters, spaces as U+2581 and one such mark in front. The adjacent pair of lowest rank merges,
leftmost first, until none is in the vocabulary; a character outside it counts as its UTF-8 bytes. No identifiers are made.

Where no piece of the vocabulary holds two given characters side by side, no merge crosses between them, so words are
counted apart and remembered. Whether words may be cut apart is checked against the vocabulary (`Merges.cut`).

Defined cases: null and empty texts count 0; texts of any length are counted whole; repeated rows give repeated rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from heapq import heapify, heappop, heappush

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.llm.common import map_arrow, table

MARK = "▁"


class Merges(dict):
    """Counts by word, made when first asked for; a bounded memory of them."""

    def __init__(self, rank: dict[str, float], most: int = 400_000):
        super().__init__()
        self.rank, self.most = rank, most
        self.pairs = {p[i : i + 2] for p in rank for i in range(len(p) - 1)}
        self.cut = not any(b == MARK != a for a, b in self.pairs)

    def __missing__(self, word: str) -> int:
        # no piece joins the two characters at a cut, so what stands between cuts is counted apart
        n, start, pairs = 0, 0, self.pairs
        for i in range(1, len(word)):
            if word[i - 1 : i + 1] not in pairs:
                n += self[word[start:i]]
                start = i
        # a part without cuts is merged, so this goes one call deep whatever the word's length
        n += self[word[start:]] if start else merged(word, self.rank)
        if len(self) >= self.most:
            self.clear()
        if len(word) <= 64:
            self[word] = n
        return n

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        text = (MARK + text).replace(" ", MARK)
        if not self.cut:
            return merged(text, self.rank)
        return sum(map(self.__getitem__, re.findall("▁+[^▁]*", text)))


def merged(word: str, rank: dict[str, float]) -> int:
    """Symbols left when nothing can be merged any more."""
    sym = list(word)
    n = left = len(sym)
    for c in sym:
        if c not in rank:
            left += len(c.encode()) - 1
    get = rank.get
    heap = [(r, i, p) for i in range(n - 1) if (r := get(p := sym[i] + sym[i + 1])) is not None]
    if not heap:
        return left
    heapify(heap)
    before, after = list(range(-1, n - 1)), list(range(1, n + 1))
    while heap:
        _, i, piece = heappop(heap)
        j = after[i]
        if sym[i] is None or j >= n or sym[i] + sym[j] != piece:
            continue
        sym[i], sym[j] = piece, None
        left -= 1
        after[i] = k = after[j]
        if k < n:
            before[k] = i
            if (r := get(p := piece + sym[k])) is not None:
                heappush(heap, (r, i, p))
        k = before[i]
        if k >= 0 and (r := get(p := sym[k] + piece)) is not None:
            heappush(heap, (r, k, p))
    return left


def vocabulary(model_path: str) -> dict[str, float]:
    """Rank by piece; control, unknown and byte pieces aren't merged to."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
    return {sp.id_to_piece(i): -sp.get_score(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))}


def count_tokens(docs: DataFrame, rank: dict[str, float], limit: int = 4096) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of each row of docs (doc_id, text). rank: of fixed size, sent once to each executor."""
    sent = docs.sparkSession.sparkContext.broadcast(rank)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges = Merges(sent.value)
        for b in batches:
            counts = [merges.count(t.as_py()) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_bytes"), pa.array(counts, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    sized = docs.select("doc_id", "text", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    out = map_arrow(sized, run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ontorank import _tokenizer_assets

    return count_tokens(table(spark, sf_dir, "documents", "doc_id", "text"), vocabulary(_tokenizer_assets.path("piece_bpe_32k.model")))
