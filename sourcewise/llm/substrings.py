"""Substring dedup by suffix automata over reference shards, routed by content anchors.

A word goes if a window of `WINDOW` consecutive words that covers it also starts in a document with a smaller doc_id. All earlier
documents are the reference, so the reference has no size bound and its automata cannot be sent to everyone;
they are built where the reference is routed instead. Each window picks the least of the hashes of its ANCHOR-word runs as
its anchor, a choice that depends on its words alone, so equal windows have equal anchors whatever document holds them. Anchors
found in one document only are dropped by an aggregate. The words around an anchor that windows choosing it can reach are its
context (75 words); equal contexts collapse to their first document, all later ones repeat it whole. What differs meets in
the shard of its anchor: contexts stream through a suffix automaton of the earlier documents' contexts, and matching statistics of
`WINDOW` words or more mark repeated windows. An anchor with more than `HOT` different contexts is not
brought together, as its automaton would not fit a task: its windows meet one by one by aggregate and join, with the same result.
Contexts and such windows are told apart by two independent 64-bit hashes of their words.

Defined results: null text has no words; fewer than `WINDOW` words lose nothing; a row with null doc_id keeps all its words and is no
reference; rows of equal doc_id are no reference to each other; windows are judged on the input; an empty table gives no rows;
other columns do not matter.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NO_ID, null_again, stash, whole_id

WINDOW = 50
ANCHOR = 25
SPAN = WINDOW - ANCHOR + 1
#: Contexts of one anchor that a task may hold: at most about 1.5 million automaton states.
HOT = 10_000
BASE = np.uint64(0x9E3779B97F4A7C15)
SECOND = np.uint64(0xD6E8FEB86659FD93)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
MEMO_WORDS = 500_000


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > MEMO_WORDS:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word, 7)
        return h


_memo = WordHashes()
_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, 4096)
        for i, b in enumerate((BASE, INVERSE)):
            steps = np.full(size, b, np.uint64)
            steps[0] = 1
            _powers[i] = np.cumprod(steps, dtype=np.uint64)
    return _powers[0][:n], _powers[1][:n]


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(33))


class Marked:
    """Rolling hashes of a document's words: anchors chosen by its windows, and the contexts around them."""

    def __init__(self, ws: list[bytes]):
        n = len(ws)
        h = np.fromiter(map(_memo.__getitem__, ws), np.uint64, n)
        up, self.down = powers(n + 1)
        self.sums, self.more = np.zeros(n + 1, np.uint64), np.zeros(n + 1, np.uint64)
        np.cumsum(h * up[:n], dtype=np.uint64, out=self.sums[1:])
        np.cumsum(mixed(h ^ SECOND) * up[:n], dtype=np.uint64, out=self.more[1:])
        grams = self.run(np.arange(n - ANCHOR + 1), ANCHOR)
        pick = np.lib.stride_tricks.sliding_window_view(grams, SPAN).argmin(axis=1) + np.arange(n - WINDOW + 1)
        self.at = np.unique(pick)
        self.anchor = grams[self.at].view(np.int64)
        self.start = np.maximum(self.at - (SPAN - 1), 0)
        self.stop = np.minimum(self.at + WINDOW, n)
        size = self.stop - self.start
        whole = (self.sums[self.stop] - self.sums[self.start]) * self.down[self.start]
        self.context = mixed(whole ^ ((self.at - self.start) * 128 + size).astype(np.uint64) * BASE).view(np.int64)
        self.other = mixed((self.more[self.stop] - self.more[self.start]) * self.down[self.start]).view(np.int64)

    def run(self, start: np.ndarray, size: int, second: bool = False) -> np.ndarray:
        sums = self.more if second else self.sums
        return mixed((sums[start + size] - sums[start]) * self.down[start])

    def keys(self):
        """(anchor, context, other) of each context, as Python numbers."""
        return zip(self.anchor.tolist(), self.context.tolist(), self.other.tolist(), strict=True)


def split(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").split()


def _anchors(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        docs, anchors, contexts, others = [], [], [], []
        for d, t in zip(b["doc_id"].array, b["text"], strict=True):
            ws = split(t)
            if len(ws) >= WINDOW and d != NO_ID:
                m = Marked(ws)
                docs.append(np.full(len(m.at), d, np.int64))
                anchors.append(m.anchor)
                contexts.append(m.context)
                others.append(m.other)
        if docs:
            yield pd.DataFrame({"anchor": np.concatenate(anchors), "context": np.concatenate(contexts), "other": np.concatenate(others), "doc": np.concatenate(docs)})


class SuffixAutomaton:
    """Suffix automaton over sequences of hashable words, extended one sequence at a time."""

    def __init__(self):
        self.next, self.link, self.size, self.breaks = [{}], [-1], [0], 0

    def _grow(self, last: int, word) -> int:
        nxt, link, size = self.next, self.link, self.size
        now = len(nxt)
        nxt.append({})
        size.append(size[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and word not in nxt[p]:
            nxt[p][word] = now
            p = link[p]
        if p >= 0:
            q = nxt[p][word]
            if size[q] == size[p] + 1:
                link[now] = q
            else:
                twin = len(nxt)
                nxt.append(dict(nxt[q]))
                size.append(size[p] + 1)
                link.append(link[q])
                while p >= 0 and nxt[p].get(word) == q:
                    nxt[p][word] = twin
                    p = link[p]
                link[q] = link[now] = twin
        return now

    def add(self, words: list) -> None:
        """Add a sequence; a break that equals no word keeps matches from crossing into the next one."""
        self.breaks += 1
        last = self._grow(getattr(self, "last", 0), self.breaks)
        for w in words:
            last = self._grow(last, w)
        self.last = last

    def matching(self, words: list) -> list[int]:
        """For each place, the length of the longest run ending there that the automaton knows."""
        out, state, length, nxt, link, size = [], 0, 0, self.next, self.link, self.size
        for w in words:
            while state and w not in nxt[state]:
                state = link[state]
                length = size[state]
            if w in nxt[state]:
                state = nxt[state][w]
                length += 1
            out.append(length)
        return out


def _masks_of(rows: list[tuple]) -> list[tuple[int, int, int, int]]:
    """(anchor, context, other, doc, words) of one anchor -> windows of each context that an earlier document has, as bits."""
    rows.sort(key=lambda r: r[3])
    automaton, out, i = SuffixAutomaton(), [], 0
    while i < len(rows):
        j = i
        while j < len(rows) and rows[j][3] == rows[i][3]:
            j += 1
        texts = [r[4].split(b" ") for r in rows[i:j]]
        for row, ws in zip(rows[i:j], texts, strict=True):
            mask = 0
            if i:
                for end, length in enumerate(automaton.matching(ws)):
                    if length >= WINDOW:
                        mask |= 1 << (end - WINDOW + 1)
            if mask:
                out.append((*row[:3], mask))
        if j < len(rows):
            for ws in texts:
                automaton.add(ws)
        i = j
    return out


def _shards(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows sorted by anchor in, masks out; a shard's automaton lives until the next anchor begins."""
    held: list = []
    for b in batches:
        out = []
        for row in zip(b["anchor"], b["context"], b["other"], b["doc"], b["words"], strict=True):
            if held and held[0][0] != row[0]:
                out += _masks_of(held)
                held = []
            held.append(row)
        yield pd.DataFrame(out, columns=["anchor", "context", "other", "mask"])
    if held:
        yield pd.DataFrame(_masks_of(held), columns=["anchor", "context", "other", "mask"])


def _words_of(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Documents with the (anchor, context) wanted of them in; the contexts' words out, for hot anchors the hash of each window."""
    for b in batches:
        out = []
        for d, t, wanted in zip(b["doc_id"], b["text"], b["wanted"], strict=True):
            ws = split(t)
            if len(ws) < WINDOW:
                continue
            m, asked = Marked(ws), {(x["anchor"], x["context"], x["other"]): x["hot"] for x in wanted}
            for key, s, e in zip(m.keys(), m.start.tolist(), m.stop.tolist(), strict=True):
                hot = asked.pop(key, None)
                if hot is None:
                    continue
                if hot:
                    at = np.arange(s, e - WINDOW + 1)
                    for bit, (h, g) in enumerate(zip(m.run(at, WINDOW).view(np.int64).tolist(), m.run(at, WINDOW, True).view(np.int64).tolist(), strict=True)):
                        out.append((*key, d, None, bit, h, g))
                else:
                    out.append((*key, d, b" ".join(ws[s:e]), None, None, None))
        yield pd.DataFrame(out, columns=["anchor", "context", "other", "doc", "words", "bit", "window", "again"]).astype({"bit": "Int64", "window": "Int64", "again": "Int64"})


def _kept(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        out = []
        for d, t, marks in zip(b["doc_id"].array, b["text"], b["marks"], strict=True):
            ws = split(t)
            total, gone = len(ws), 0
            if marks is not None and total >= WINDOW:
                m, by_key = Marked(ws), {(x["anchor"], x["context"], x["other"]): x["mask"] for x in marks}
                edge = np.zeros(total + 1, np.int64)
                for key, s, e in zip(m.keys(), m.start.tolist(), m.stop.tolist(), strict=True):
                    mask = by_key.get(key, 0)
                    for bit in range(e - s - WINDOW + 1) if mask else ():
                        if mask >> bit & 1:
                            edge[s + bit] += 1
                            edge[s + bit + WINDOW] -= 1
                covered = np.cumsum(edge[:-1]) > 0
                gone = int(covered.sum())
                if gone:
                    ws = [w for w, c in zip(ws, covered.tolist(), strict=True) if not c]
            out.append((d, total, gone, b" ".join(ws)))
        yield pd.DataFrame(out, columns=["doc_id", "n_words", "n_removed", "kept"])


def with_texts(docs: DataFrame, lists: DataFrame, how: str) -> DataFrame:
    """Join documents to one row of lists for each doc."""
    return docs.join(lists, docs["doc_id"] == lists["doc"], how)


def marks(docs: DataFrame) -> DataFrame:
    """(doc, anchor, context, other, mask): windows, as bits from the context's start, that an earlier document has."""
    key = ["anchor", "context", "other"]
    keyed = "anchor long, context long, other long"
    found = stash(docs.mapInPandas(_anchors, f"{keyed}, doc long"), "substring-anchors")
    shared = found.groupBy("anchor").agg(F.min("doc").alias("d0"), F.max("doc").alias("d1")).filter("d0 < d1").select("anchor")
    live = stash(found.join(shared, "anchor"), "substring-shared")
    contexts = stash(live.groupBy(*key).agg(F.min("doc").alias("d0"), F.max("doc").alias("d1")), "substring-contexts")
    several = contexts.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("anchor", (F.col("n") > HOT).alias("hot"))
    wanted = contexts.join(several, "anchor").groupBy(F.col("d0").alias("doc")).agg(F.collect_list(F.struct(*key, "hot")).alias("wanted"))
    asked = with_texts(docs, wanted, "inner").select("doc_id", "text", "wanted")
    words = stash(asked.mapInPandas(_words_of, f"{keyed}, doc long, words binary, bit long, window long, again long"), "substring-words")
    cold = words.filter("words is not null").select(*key, "doc", "words").repartition("anchor").sortWithinPartitions("anchor").mapInPandas(_shards, f"{keyed}, mask long")
    windows = words.filter("words is null").select(*key, "doc", "bit", "window", "again")
    first = windows.groupBy("anchor", "window", "again").agg(F.min("doc").alias("first")).filter("first is not null")
    hot = windows.join(first, ["anchor", "window", "again"]).filter("doc > first").select(*key, F.expr("shiftleft(1L, cast(bit AS int))").alias("mask"))
    # repeated rows give a mask or a bit of it twice, hence the or
    own = cold.unionByName(hot).groupBy(*key).agg(F.bit_or("mask").alias("mask"))
    known = contexts.join(own, key, "left").filter("mask is not null or d0 < d1")
    whole = (1 << SPAN) - 1
    rows = live.dropDuplicates().join(known, key)
    return rows.select("doc", *key, F.when(F.col("doc") > F.col("d0"), F.lit(whole).cast("long")).otherwise(F.col("mask")).alias("mask")).filter("mask is not null")


def deduplicated(docs: DataFrame, doc_id="doc_id", text="text") -> DataFrame:
    """Per document: doc_id, n_words, n_removed and kept, the words that stay joined by one space (UTF-8 bytes)."""
    rows = docs.select(whole_id(doc_id).alias("doc_id"), F.col(text).alias("text"))
    found = marks(rows).groupBy("doc").agg(F.collect_list(F.struct("anchor", "context", "other", "mask")).alias("marks"))
    joined = with_texts(rows, found, "left").select("doc_id", "text", "marks")
    return null_again(joined.mapInPandas(_kept, "doc_id long, n_words long, n_removed long, kept binary"))


def digest(docs: DataFrame) -> DataFrame:
    return deduplicated(docs).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
