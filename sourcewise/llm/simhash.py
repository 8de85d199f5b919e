"""SimHash near-duplicates: Golay-code keys, pigeonhole over segments, verification, components.

A fingerprint's 64 bits are cut into four blocks of 16. Of at most 3 differing bits none falls into at least one block, and
of the two halves (24 bits) of the other three blocks one holds at most one. The binary Golay code is perfect:
each 23-bit word has one codeword within 3 bits. The keys of a half are the codewords of its first 23 bits and of their
23 one-bit neighbours, so two halves that differ in at most one bit share a key (a word three bits from its codeword
has six keys, any other one). Rows (block, half, the block's bits, a codeword of the half) -> fingerprint, about 42 for each
fingerprint over 2^28 buckets for each of the eight choices, therefore bring every linked pair together. Copies collapse to
one fingerprint before. Within a bucket distances are verified
and only a spanning forest of its links leaves the task; in buckets above `BIG` the other 48 bits are cut in six, of which a linked
pair agrees in at least three, and each choice of three is searched by itself. Components join by alternating large and small stars.

Defined results: null and blank texts have fingerprint zero and link like any other; ties and repeated rows share a
fingerprint and so a component; a null doc_id is never the smallest unless all are; an empty table gives no
rows; other columns do not matter.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import null_again, stash, whole_id, with_maybe

BLOCK = 16
REACH = 3
BIG = 4096
#: Generator polynomial of the binary Golay code of length 23.
GOLAY = 0xC75


def fingerprint(text: str | None) -> int:
    """Bit set if set in over half of the XXH64 (seed 42) of 3-word shingles of the lower-cased text."""
    import xxhash

    ws = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not ws:
        return 0
    if len(ws) < 3:
        return xxhash.xxh64_intdigest(b" ".join(ws), 42)
    digest, join = xxhash.xxh64_digest, b" ".join
    total, ones = len(ws) - 2, np.zeros(64, np.int64)
    for at in range(0, total, 1 << 16):
        part = ws[at : at + (1 << 16) + 2]
        raw = b"".join([digest(join(x), 42) for x in zip(part, part[1:], part[2:], strict=False)])
        ones += np.unpackbits(np.frombuffer(raw, np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > total).tobytes(), "big")


def _fingerprints(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        fp = np.fromiter((fingerprint(t) for t in b["text"]), np.uint64, len(b))
        yield pd.DataFrame({"doc_id": b["doc_id"].array, "th": b["th"], "fp": fp.view(np.int64)})


def fingerprints(docs: DataFrame, doc_id="doc_id", text="text") -> DataFrame:
    """doc_id, th (hash of the text), fp of every row."""
    rows = docs.select(whole_id(doc_id).alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("th"))
    return null_again(rows.mapInPandas(_fingerprints, "doc_id long, th long, fp long"))


def _remainders(v: np.ndarray) -> np.ndarray:
    v = v.astype(np.uint32).copy()
    for bit in range(22, 10, -1):
        v ^= np.where(v >> bit & 1, np.uint32(GOLAY << (bit - 11)), np.uint32(0))
    return v


def _leaders() -> np.ndarray:
    """Error pattern of at most three bits for each of the 2048 remainders."""
    bits = 1 << np.arange(23, dtype=np.uint32)
    one = bits
    two = (bits[:, None] | bits[None, :])[np.triu_indices(23, 1)]
    three = np.unique((two[:, None] | bits[None, :]).ravel())
    three = three[np.bitwise_count(three) == 3]
    errors = np.concatenate([np.zeros(1, np.uint32), one, two, three]).astype(np.uint32)
    out = np.zeros(2048, np.uint32)
    out[_remainders(errors)] = errors
    return out


LEADERS = _leaders()


def segment_keys(v: np.ndarray) -> np.ndarray:
    """(n, 6) 12-bit codeword numbers of each 23-bit word; a row with fewer keys repeats its first."""
    near = v[:, None].astype(np.uint32) ^ np.concatenate([np.zeros(1, np.uint32), 1 << np.arange(23, dtype=np.uint32)])
    words = np.sort((near ^ LEADERS[_remainders(near.ravel()).reshape(near.shape)]) >> 11, axis=1)
    fresh = np.ones(words.shape, bool)
    fresh[:, 1:] = words[:, 1:] != words[:, :-1]
    out = np.repeat(words[:, :1], 6, axis=1)
    rank = np.cumsum(fresh, axis=1) - 1
    rows, cols = np.nonzero(fresh)
    out[rows, rank[rows, cols]] = words[rows, cols]
    return out


def without_block(fp: np.ndarray, block: int) -> np.ndarray:
    """The 48 bits beside a block, closed up."""
    low = np.uint64((1 << (BLOCK * block)) - 1)
    return (fp & low) | (fp >> np.uint64(BLOCK) & ~low)


def pair_keys(fp: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each choice of block and half, (n, 6) keys and which of them are the first of their kind in the row."""
    for block in range(4):
        exact = (fp >> np.uint64(BLOCK * block) & np.uint64(0xFFFF)).astype(np.int64)
        rest = without_block(fp, block) if block < 3 else fp & np.uint64((1 << 48) - 1)
        for half in range(2):
            words = segment_keys(rest >> np.uint64(24 * half) & np.uint64((1 << 23) - 1))
            fresh = np.ones(words.shape, bool)
            fresh[:, 1:] = words[:, 1:] != words[:, :1]
            yield (np.int64((2 * block + half) << 28) | exact[:, None] << 12 | words.astype(np.int64)).astype(np.int32), fresh


def _keys(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        for at in range(0, len(b), 4096):
            signed = b["fp"].to_numpy(np.int64)[at : at + 4096]
            for key, fresh in pair_keys(signed.view(np.uint64)):
                yield pd.DataFrame({"key": key[fresh], "fp": signed[np.nonzero(fresh)[0]]})


def _forest(fp: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the links among distinct fingerprints."""
    out, rest = [], fp.copy()
    while len(rest) > 1:
        frontier, rest = [rest[0]], rest[1:]
        while frontier and len(rest):
            x = frontier.pop()
            hit = np.bitwise_count(rest ^ x) <= REACH
            if hit.any():
                got = rest[hit]
                rest = rest[~hit]
                out += [(int(x), int(y)) for y in got]
                frontier.extend(got)
    return out


def bucket_links(fp: np.ndarray, key: int) -> list[tuple[int, int]]:
    """Links enough to connect a bucket's fingerprints, which all share the block that the key names."""
    if len(fp) <= BIG:
        return _forest(fp)
    block = key >> 29
    rest = without_block(fp, block) if block < 3 else fp & np.uint64((1 << 48) - 1)
    out = []
    for three in combinations(range(6), 3):
        shared = np.zeros(len(fp), np.uint64)
        for i in three:
            shared = shared << np.uint64(8) | (rest >> np.uint64(8 * i) & np.uint64(0xFF))
        order = np.argsort(shared, kind="stable")
        for part in np.split(fp[order], np.nonzero(np.diff(shared[order]))[0] + 1):
            if len(part) > 1:
                out += _forest(part)
    return out


def _links(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows sorted by key in, links out; a bucket is closed when the next key begins."""
    held_k, held_f = np.empty(0, np.int32), np.empty(0, np.int64)

    def closed(k: np.ndarray, f: np.ndarray) -> pd.DataFrame:
        bounds = np.concatenate([[0], np.nonzero(np.diff(k))[0] + 1, [len(k)]])
        sizes = np.diff(bounds)
        fp = f.view(np.uint64)
        a, b = [np.empty(0, np.uint64)], [np.empty(0, np.uint64)]
        size_of = np.repeat(sizes, sizes)
        small = np.nonzero((size_of > 1) & (size_of <= 24))[0]
        for lag in range(1, 24):
            small = small[small + lag < len(k)]
            small = small[k[small] == k[small + lag]]
            if not len(small):
                break
            near = small[np.bitwise_count(fp[small] ^ fp[small + lag]) <= REACH]
            a.append(fp[near])
            b.append(fp[near + lag])
        for g in np.nonzero(sizes > 24)[0]:
            if edges := bucket_links(fp[bounds[g] : bounds[g + 1]], int(k[bounds[g]])):
                a.append(np.array([x for x, _ in edges], np.uint64))
                b.append(np.array([y for _, y in edges], np.uint64))
        a, b = np.concatenate(a).view(np.int64), np.concatenate(b).view(np.int64)
        return pd.DataFrame({"a": np.minimum(a, b), "b": np.maximum(a, b)}).drop_duplicates()

    for batch in batches:
        held_k, held_f = np.concatenate([held_k, batch["key"].to_numpy(np.int32)]), np.concatenate([held_f, batch["fp"].to_numpy(np.int64)])
        if len(held_k) < 200_000:
            continue
        cut = int(np.searchsorted(held_k, held_k[-1], "left"))
        if cut:
            yield closed(held_k[:cut], held_f[:cut])
            held_k, held_f = held_k[cut:], held_f[cut:]
    if len(held_k):
        yield closed(held_k, held_f)


def links(distinct: DataFrame) -> DataFrame:
    """(a, b) with a < b: links enough to connect whatever is within 3 bits among the distinct fingerprints."""
    keyed = distinct.select("fp").mapInPandas(_keys, "key int, fp long")
    return keyed.repartition("key").sortWithinPartitions("key").mapInPandas(_links, "a long, b long").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(a, b) edges -> (node, root): root the smallest node reachable. Alternates large and small stars until nothing changes."""
    edges = stash(edges, "star")
    before = None
    while True:
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("m").alias("a"), F.col("b")).filter("a < b").distinct()
        own = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(own, "b")
        small = small.select(F.col("m").alias("x"), F.col("b").alias("y")).unionAll(small.select(F.col("m").alias("x"), F.col("a").alias("y")))
        edges = stash(small.filter("x < y").distinct().select(F.col("x").alias("a"), F.col("y").alias("b")), "star")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before:
            return edges.select(F.col("b").alias("node"), F.col("a").alias("root"))
        before = now


def linked(docs: DataFrame, doc_id="doc_id", text="text") -> DataFrame:
    """Per document: doc_id, th, fp, root (of its component), component_id (smallest doc_id reachable)."""
    marked = stash(fingerprints(docs, doc_id, text), "simhash")
    distinct = marked.groupBy("fp").agg(F.min("doc_id").alias("least"))
    roots = components(links(distinct))
    rooted = stash(distinct.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root")), "simhash-roots")
    classes = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    return marked.join(rooted.join(classes, "root").select("fp", "root", "component_id"), "fp").select("doc_id", "th", "fp", "root", "component_id")


def digest(docs: DataFrame) -> DataFrame:
    return linked(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def deduplicated(docs: DataFrame) -> DataFrame:
    """One row of each component stays: that with the smallest doc_id, the first by its text where ids repeat or all are null.

    Rows alone in their component stay where they are; only rows that a bitmap takes for others travel."""
    found = linked(docs.select("doc_id", "text"))
    shared = found.groupBy("root").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("root")
    shared = stash(found.join(shared, "root", "left_semi").select("doc_id", "th", "root", "component_id"), "simhash-shared")
    stays = F.col("doc_id").eqNullSafe(F.col("component_id"))
    verdict = shared.select(F.col("doc_id").alias("stay_id"), F.col("th").alias("stay_th"), F.col("root").alias("stay_root"), stays.alias("stays")).distinct()
    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("stay_hash"), F.struct(*docs.columns).alias("whole_row"))
    rows = with_maybe(rows, F.xxhash64("doc_id", "stay_hash"), shared, F.xxhash64("doc_id", "th"))
    judged = rows.filter("maybe").join(verdict, F.col("doc_id").eqNullSafe(F.col("stay_id")) & (F.col("stay_hash") == F.col("stay_th")), "left").filter("stay_root is null or stays")
    alone = lambda c: F.when(F.col("stay_root").isNull(), F.col(c)).alias(f"alone_{c}")
    kept = judged.groupBy("stay_root", alone("doc_id"), alone("stay_hash")).agg(F.min(F.struct("text", "whole_row")).alias("r")).select("r.whole_row.*")
    return kept.unionByName(rows.filter("not maybe").select("whole_row.*"))
