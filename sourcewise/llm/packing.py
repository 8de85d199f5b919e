"""Best-fit packing by a configuration linear program over the length histogram.

Documents become token pieces (word-memoised tokenizer calls). Only the histogram of piece lengths, at most
`CONTEXT` rows, reaches the driver. There a covering program over configurations (multisets of lengths
that fit one sequence) is solved by multiplicative weights: lengths covered less than their share gain weight, and
a knapsack by dynamic programming prices the best next configuration. Every pricing also bounds the number of sequences
from below: the weights of all pieces over the weight of the dearest configuration. The fractional solution is rounded, the
most used configurations first, as far as pieces are left. What rounding leaves over is priced again at its own sizes: a
configuration of the longest piece left and the fullest set beside it, by the same programming on sets of reachable
sums, as often as pieces allow, until all are placed. All of it is counted in runs rather than single
sequences, so the plan's size depends on distinct lengths and not on the corpus. Pieces then take their places by their rank
among pieces of equal length; ranks come from counts by (length, bucket) and an order inside each bucket, a length having a
bucket for every `BUCKET_ROWS` pieces.

Defined results: null text counts as empty, a document of one token (the end mark); repeated rows are packed once each;
an empty table gives no rows; other columns do not matter. Every piece is in exactly one sequence.
"""

from __future__ import annotations

import math
import re
import zlib
from array import array
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stash

CONTEXT = 4096
END_ID = 1
BUCKET_ROWS = 50_000
#: What a Python worker holds: words and characters of a memo's generation, characters whose words are looked up together, words and rows taken at once.
MEMO_WORDS, MEMO_CHARS = 150_000, 4_000_000
BLOCK_CHARS = 1_000_000
LEARN_WORDS, SLICE_ROWS = 4_000, 64
#: Letters of ASCII and Latin-1 that stand composed and lower alike everywhere, then marks that the tokenizer splits off.
PLAIN = re.compile(r"([A-Za-z\u00C0-\u00D6\u00D8-\u00F6\u00F8-\u00FF]+)([.,!?;:*&%$#|]+|)").fullmatch
_tokenizers: dict[str, object] = {}


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    from sourcewise import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordTokenizer:
    """Ids of texts by a tokenizer whose splits never cross a space or line end, remembered by word as little-endian bytes.

    Words new to the memo are encoded together. The plain ones, letters with closing marks, run through the same model
    as one line without the normaliser and the splitting pattern, which do nothing to them beyond lower-casing;
    each of their one or two splits ends in a token with the end-of-word suffix, where the ids are cut. One whose letters are
    remembered in lower case takes their ids and those of its one closing mark. A full memo
    becomes the older of two generations, whose words move up when they are met again; full is counted in words and in
    characters, so that long words take no more memory than short ones."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.real = Tokenizer.from_file(path)
        self.line = Tokenizer(self.real.model)  # the same model, held once
        self.line.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.Punctuation("contiguous"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        vocabulary, suffix = self.real.get_vocab(), self.real.model.end_of_word_suffix
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closes[[n for token, n in vocabulary.items() if token.endswith(suffix)]] = True
        self.memo, self.older, self.held = {"": b""}, {}, 0
        self.marks = {"": b""} | {m: array("I", self.real.encode(m, add_special_tokens=False).ids).tobytes() for m in ".,!?;:*&%$#|"}

    def _encode_each(self, words: list[str]) -> None:
        for w, e in zip(words, self.real.encode_batch_fast(words, add_special_tokens=False), strict=True):
            self.memo[w] = array("I", e.ids).tobytes()

    def _learn(self, words: list[str]) -> None:
        plain, splits, rest, memo, older = [], [], [], self.memo, self.older
        for w in words:
            m = PLAIN(w)
            if not m:
                rest.append(w)
                continue
            stem, marks = m[1].lower(), m[2]
            ids, closing = memo.get(stem) or older.get(stem), self.marks.get(marks)
            if ids is not None and closing is not None:
                memo[w] = ids + closing
            else:
                plain.append(w)
                splits.append(2 if marks else 1)
        if plain:
            ids = np.asarray(self.line.encode_batch_fast([" ".join(plain).lower()], add_special_tokens=False)[0].ids, "<u4")
            ends = np.nonzero(self.closes[ids])[0] + 1
            last = np.cumsum(splits) - 1
            if len(ends) == last[-1] + 1:
                raw, start = ids.tobytes(), 0
                for w, stop in zip(plain, (4 * ends[last]).tolist(), strict=True):
                    memo[w] = raw[start:stop]
                    start = stop
            else:
                rest += plain
        if rest:
            self._encode_each(rest)

    def ready(self, words: set[str]) -> None:
        """Have all these words in the memo."""
        if len(self.memo) > MEMO_WORDS or self.held > MEMO_CHARS:
            self.memo, self.older, self.held = {"": b""}, self.memo, 0
        fresh = words.difference(self.memo)
        self.held += sum(map(len, fresh))
        new = list(fresh.difference(self.older))
        known = fresh.difference(new)
        self.memo.update(zip(known, map(self.older.__getitem__, known), strict=True))
        for at in range(0, len(new), LEARN_WORDS):
            self._learn(new[at : at + LEARN_WORDS])

    def batches(self, texts: Iterable[str]) -> Iterator[bytes]:
        """Ids of every text, in blocks of `BLOCK_CHARS` characters or one longer text."""
        block, size = [], 0
        for t in texts:
            block.append(t.replace("\n", " ").split(" "))
            size += len(t)
            if size >= BLOCK_CHARS:
                yield from self._encoded(block)
                block, size = [], 0
        yield from self._encoded(block)

    def _encoded(self, block: list[list[str]]) -> Iterator[bytes]:
        self.ready(set().union(*block))
        for words in block:
            yield b"".join(map(self.memo.__getitem__, words))


def tokenizer(path: str) -> WordTokenizer:
    if path not in _tokenizers:
        _tokenizers[path] = WordTokenizer(path)
    return _tokenizers[path]


def each_text(column: pa.Array) -> Iterator[str]:
    """Texts of an Arrow column (null: empty), a few at a time as Python strings."""
    for at in range(0, len(column), SLICE_ROWS):
        for t in column.slice(at, SLICE_ROWS).to_pylist():
            yield t or ""


def pieces(docs: DataFrame, path: str | None = None, context: int = CONTEXT, doc_id="doc_id", text="text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece; the tokenizer's file is opened where the tasks run."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        encode, end = tokenizer(path or vocabulary()), np.asarray([END_ID], "<u4").tobytes()
        for b in batches:
            out = []
            for row, ids in enumerate(encode.batches(each_text(b.column(1)))):
                ids += end
                for n, at in enumerate(range(0, len(ids), 4 * context)):
                    part = ids[at : at + 4 * context]
                    out.append((row, n, at // 4, len(part) // 4, zlib.crc32(part)))
            rows, *numbers = np.asarray(out, np.int64).reshape(-1, 5).T
            columns = [b.column(0).take(pa.array(rows)), *(pa.array(x, t) for x, t in zip(numbers, [pa.int32(), pa.int64(), pa.int64(), pa.int64()], strict=True))]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "piece", "start", "length", "ids_crc32"])

    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(cut, "doc_id long, piece int, start long, length long, ids_crc32 long")


def knapsack(price: np.ndarray, capacity: int) -> list[int]:
    """Lengths of the dearest multiset that fits; price[l] is that of length l (0: none)."""
    lengths = np.nonzero(price > 0)[0]
    if not len(lengths):
        return []
    best, pick = np.zeros(capacity + 1), np.zeros(capacity + 1, np.int64)
    values = price[lengths]
    reach = np.searchsorted(lengths, np.arange(capacity + 1), "right")
    for c in range(int(lengths[0]), capacity + 1):
        n = reach[c]
        worth = values[:n] + best[c - lengths[:n]]
        k = int(worth.argmax())
        if worth[k] > best[c - 1]:
            best[c], pick[c] = worth[k], lengths[k]
        else:
            best[c] = best[c - 1]
    out, c = [], capacity
    while c > 0:
        if pick[c]:
            out.append(int(pick[c]))
            c -= int(pick[c])
        else:
            c -= 1
    return out


class Program:
    """Fractional uses of configurations that cover the lengths, by multiplicative weights with knapsack pricing, and a lower bound of sequences."""

    def __init__(self, counts: np.ndarray, capacity: int, rounds: int = 160, rate: float = 6.0, step: float = 0.25):
        self.uses: dict[tuple[tuple[int, int], ...], float] = {}
        size = np.arange(len(counts), dtype=float)
        have, covered = counts > 0, np.zeros(len(counts))
        total = float((counts * size).sum())
        self.bound = -(-int(total) // capacity)
        for _ in range(rounds):
            share = np.where(have, covered / np.maximum(counts, 1), 1.0)
            open_ = have & (share < 1)
            done = float((np.minimum(share, 1) * counts * size)[have].sum()) / max(total, 1.0)
            if not open_.any() or done > 0.995:
                break
            price = np.where(open_, size * np.exp(rate * (done - share)), 0.0)
            lengths, copies = np.unique(knapsack(price, capacity), return_counts=True)
            self.bound = max(self.bound, math.ceil(float((counts * price).sum()) / float((price[lengths] * copies).sum()) - 1e-6))
            left = np.maximum(counts[lengths] - covered[lengths], 0)
            amount = max(float((left / copies).min()), step * float((counts[lengths] / copies).min()))
            key = tuple(zip(lengths.tolist(), copies.tolist(), strict=True))
            self.uses[key] = self.uses.get(key, 0.0) + amount
            covered[lengths] += amount * copies


def fullest(left: np.ndarray, capacity: int) -> tuple[tuple[int, int], ...]:
    """(length, copies) of a configuration with the longest length left and the fullest set beside it, longer ones preferred.

    Sums reachable with the lengths so far are the bits of one integer, and copies come in powers of two."""
    lengths = np.nonzero(left)[0][::-1].tolist()
    first = lengths[0]
    room = capacity - first
    fits, items, reach = (1 << (room + 1)) - 1, [], [1]
    for length in lengths:
        if length > room:
            continue
        many = min(int(left[length]) - (length == first), room // length)
        part = 1
        while many > 0 and not reach[-1] >> room & 1:
            used = min(part, many)
            items.append((length, used))
            reach.append(reach[-1] | (reach[-1] << (length * used)) & fits)
            many -= used
            part *= 2
        if reach[-1] >> room & 1:
            break
    copies, at = Counter({first: 1}), reach[-1].bit_length() - 1
    for (length, used), before in zip(reversed(items), reversed(reach[:-1]), strict=True):
        if not before >> at & 1:
            copies[length] += used
            at -= length * used
    return tuple(sorted(copies.items()))


class Plan:
    """Runs (length, rank, count, sequence, copies): `count` pieces of a length, from `rank` on, go to sequences from `sequence` on, `copies` to each."""

    def __init__(self, histogram: dict[int, int], capacity: int = CONTEXT):
        self.runs: list[tuple[int, int, int, int, int]] = []
        self.sequences, self.by_program, self.by_rest = 0, 0, 0
        self.left, self.taken = np.zeros(capacity + 1, np.int64), np.zeros(capacity + 1, np.int64)
        for length, n in histogram.items():
            self.left[length] = n
        program = Program(self.left.astype(float), capacity)
        self.bound = program.bound
        for key, amount in sorted(program.uses.items(), key=lambda x: (-x[1], x[0])):
            self.by_program += self._use(key, math.ceil(amount - 1e-9))
        while self.left.any():
            self.by_rest += self._use(fullest(self.left, capacity), None)

    def _use(self, key: tuple[tuple[int, int], ...], limit: int | None) -> int:
        """Use a configuration as often as pieces are left, at most `limit` times; pieces placed."""
        n = min(int(self.left[length] // copies) for length, copies in key)
        n = n if limit is None else min(n, limit)
        if n <= 0:
            return 0
        for length, copies in key:
            self.runs.append((length, int(self.taken[length]), n * copies, self.sequences, copies))
            self.taken[length] += n * copies
            self.left[length] -= n * copies
        self.sequences += n
        return n * sum(copies for _, copies in key)


def packed(parts: DataFrame, capacity: int = CONTEXT) -> DataFrame:
    """`parts` (written, from `pieces`) with sequence_id and offset."""
    histogram = {int(r["length"]): int(r["n"]) for r in parts.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most `capacity` rows
    by_length: dict[int, list] = {}
    for length, *run in Plan(histogram, capacity).runs:
        by_length.setdefault(length, []).append(tuple(int(x) for x in run))
    spark = parts.sparkSession
    rows = [(length, -(-histogram[length] // BUCKET_ROWS), runs) for length, runs in by_length.items()]
    table = spark.createDataFrame(rows or [(0, 1, [(0, 0, 0, 1)])], "length long, buckets long, runs array<struct<rank:long,count:long,sequence:long,copies:long>>")

    dealt = parts.join(F.broadcast(table.select("length", "buckets")), "length").withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.col("buckets"))).drop("buckets")
    before = F.sum("n").over(Window.partitionBy("length").orderBy("bucket")) - F.col("n")
    starts = dealt.groupBy("length", "bucket").agg(F.count(F.lit(1)).alias("n")).select("length", "bucket", before.alias("before"))
    inner = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "start", "ids_crc32")) - 1
    ranked = dealt.withColumn("inner", inner).join(starts, ["length", "bucket"]).withColumn("rank_", F.col("inner") + F.col("before"))
    own = F.element_at(F.filter("runs", lambda r: (F.col("rank_") >= r["rank"]) & (F.col("rank_") < r["rank"] + r["count"])), 1)
    placed = ranked.join(F.broadcast(table.select("length", "runs")), "length").withColumn("run", own)
    numbered = placed.withColumn("sequence_id", (F.col("run.sequence") + F.expr("(rank_ - run.rank) div run.copies")).cast("long"))
    offset = F.sum("length").over(Window.partitionBy("sequence_id").orderBy(F.col("length").desc(), "rank_")) - F.col("length")
    return numbered.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", offset.cast("long").alias("offset"))


def pack(docs: DataFrame, path: str | None = None, capacity: int = CONTEXT) -> DataFrame:
    return packed(stash(pieces(docs, path, capacity), "pieces"), capacity)
