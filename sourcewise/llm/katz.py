"""Katz backoff bigram model: Good-Turing discounts, exactly normalised backoff weights, partitioned tables.

Training counts never gather in one place and tokens never travel one by one. Documents are read in blocks of about `BLOCK` tokens.
A block asks the word table for the training counts of its distinct words and the pair table for those of its distinct word
pairs and for the followers of each known first word (also where only unknown words follow it); requests are packed (sorted, one row for each block and partition) and carry the block's own training counts, so the
same exchange builds the tables and answers the questions. Word partitions answer with a word's number and
count; pair partitions, dealt by first word (very frequent first words are salted by the second), answer with a pair's count and,
for each first word, how many followers it has at each count up to `CUTOFF` and the unigram mass of those followers; for salted
first words these are totalled over the partitions in one small table that every block gets. From these a
block works out each token by recursion: a pair seen in training scores its discounted share; any other one scores
the first word's backoff weight times the unigram share of the second; a word not seen in training scores the unigram mass
left to unknown words.

For each first word the shares of seen followers and the weighted unigram shares of all other words (the unknown word
included) add up to one. Counts and discounts cover all training documents; words are told apart by 64-bit hashes.

Defined results: null text counts as empty, a document of one end token; a null doc_id hashes as the empty text; repeated rows count once each;
with no training documents every word is unknown; an empty table gives no rows; other columns do not matter.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NO_ID, null_again, stash, whole_id

BLOCK = 1_500_000
CUTOFF = 5
DOCS_PER_PART = 6000
SALTED = 20_000
SALTS = 64
END = 1
START_ID = np.uint64((1 << 32) - 1)
UNKNOWN_ID = np.uint64((1 << 32) - 2)
MEMO_WORDS = 500_000


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > MEMO_WORDS:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word, 10) | 2
        return h


_memo = WordHashes()


def held_out(doc_id) -> bool:
    return zlib.crc32(b"" if doc_id is None or doc_id is pd.NA else str(int(doc_id)).encode()) % 10 == 0


def pack(a: np.ndarray) -> bytes:
    """Bytes of an array, byte planes apart and differences taken where it ascends, compressed."""
    import zstandard

    kind = a.dtype.str.encode().ljust(4)
    up = len(a) > 1 and a.dtype.kind == "u" and bool((a[1:] >= a[:-1]).all())
    x = np.concatenate([a[:1], np.diff(a)]) if up else a
    planes = np.ascontiguousarray(x.view(np.uint8).reshape(len(a), -1).T) if len(a) else x
    return kind + (b"d" if up else b"-") + len(a).to_bytes(8, "little") + zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def unpack(raw: bytes) -> np.ndarray:
    import zstandard

    kind, up, n = np.dtype(raw[:4].decode().strip()), raw[4:5] == b"d", int.from_bytes(raw[5:13], "little")
    if not n:
        return np.empty(0, kind)
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw[13:]), np.uint8).reshape(kind.itemsize, n)
    x = np.ascontiguousarray(planes.T).view(kind).ravel()
    return np.cumsum(x, dtype=kind) if up else x


def spread(x: np.ndarray) -> np.ndarray:
    """Mixed bits, so that parts are even whatever the values are."""
    x = x.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(32)


BLOCKS = "block long, part int, docs binary, sizes binary, tokens binary, words binary, counts binary"


def _blocks(parts: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        context = TaskContext.get()
        number = (context.partitionId() if context else 0) << 24
        ids, hashes, sizes, held = [], [], [], 0

        def close() -> pd.DataFrame:
            nonlocal number, ids, hashes, sizes, held
            tokens, local = np.unique(np.concatenate(hashes), return_inverse=True)
            training = np.repeat(np.array([not held_out(d) for d in ids]), sizes)
            counts = np.bincount(local[training], minlength=len(tokens)).astype(np.uint32)
            known = np.array([NO_ID if d is None else d for d in ids], np.int64)
            rows = [(number, -1, pack(known), pack(np.array(sizes, np.uint32)), pack(local.astype(np.uint32)), None, None)]
            part = (spread(tokens) % np.uint64(parts)).astype(np.int64)
            for p in np.unique(part):
                own = part == p
                rows.append((number, int(p), None, None, None, pack(tokens[own]), pack(counts[own])))
            number, ids, hashes, sizes, held = number + 1, [], [], [], 0
            return pd.DataFrame(rows, columns=[c.split()[0] for c in BLOCKS.split(", ")])

        for b in batches:
            for d, t in zip(b["doc_id"].array, b["text"], strict=True):
                ws = (t or "").encode("utf-8", "surrogatepass").lower().split()
                h = np.empty(len(ws) + 1, np.uint64)
                h[:-1] = np.fromiter(map(_memo.__getitem__, ws), np.uint64, len(ws))
                h[-1] = END
                ids.append(None if d == NO_ID else int(d))
                hashes.append(h)
                sizes.append(len(h))
                held += len(h)
                if held >= BLOCK:
                    yield close()
        if ids:
            yield close()

    return run


def _by_part(answer, schema: str):
    """Rows sorted by part in, answers of whole parts out."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names, held, now = [c.split()[0] for c in schema.split(", ")], [], None
        for b in batches:
            for row in b.itertuples(index=False):
                if held and row.part != now:
                    yield pd.DataFrame(answer(held), columns=names)
                    held = []
                now = row.part
                held.append(row)
        if held:
            yield pd.DataFrame(answer(held), columns=names)

    return run


WORDS = "block long, part int, numbers binary, counts binary, known long, total long, rates array<long>"


def _word_table(rows: list) -> list[tuple]:
    """Requests of one word partition -> for each block the words' numbers in the partition and training counts; totals on one row."""
    asked, counts = [unpack(r.words) for r in rows], [unpack(r.counts) for r in rows]
    words, at = np.unique(np.concatenate(asked), return_inverse=True)
    total = np.bincount(at, weights=np.concatenate(counts)).astype(np.int64)
    number = np.where(total > 0, np.cumsum(total > 0) - 1, -1).astype(np.int64)
    out, i = [], 0
    for r, w in zip(rows, asked, strict=True):
        own = at[i : i + len(w)]
        out.append((r.block, r.part, pack(np.where(number[own] < 0, UNKNOWN_ID, number[own].astype(np.uint64)).astype(np.uint32)), pack(total[own].astype(np.uint64)), 0, 0, None))
        i += len(w)
    rates = np.bincount(np.minimum(total, CUTOFF + 2), minlength=CUTOFF + 3).tolist()
    out[0] = (*out[0][:4], int((total > 0).sum()), int(total.sum()), rates)
    return out


def discounts(rates: list[int]) -> list[float]:
    """Good-Turing ratios for counts 1..CUTOFF from counts of counts (index r), each within (0, 1); half a count off where they do not hold."""
    out = []
    n1 = rates[1]
    tail = (CUTOFF + 1) * rates[CUTOFF + 1] / n1 if n1 else 1.0
    for r in range(1, CUTOFF + 1):
        raw = ((r + 1) * rates[r + 1] / (r * rates[r]) - tail) / (1 - tail) if rates[r] and tail < 1 else 0.0
        out.append(raw if 0 < raw < 1 else (r - 0.5) / r)
    return out


class Unigrams:
    """Shares of single words: discounted counts over all training tokens, what is left for the unknown word."""

    def __init__(self, known: int, total: int, rates: list[int]):
        self.known, self.total = known, total
        self.d = np.array([0.0, *discounts(rates), 1.0])
        kept = sum(r * n * self.d[r] for r, n in enumerate(rates[: CUTOFF + 1])) + (total - sum(r * n for r, n in enumerate(rates[: CUTOFF + 1])))
        left = (1 - kept / total) if total else 1.0
        # without rare words nothing is discounted: one more token, unknown, is then taken as seen
        self.scale = 1.0 if left > 0 or not total else total / (total + 1)
        self.unknown = left if left > 0 else 1.0 / (total + 1)

    def share(self, counts: np.ndarray) -> np.ndarray:
        c = counts.astype(float)
        return np.where(counts > 0, self.scale * self.d[np.minimum(counts, CUTOFF + 1).astype(np.int64)] * c / max(self.total, 1), self.unknown)


PAIRS = "block long, part int, first binary, salted binary, width binary, second binary, counts binary, second_counts binary"
SEEN = "block long, part int, counts binary, first binary, followers binary, mass binary, rates array<long>, salted array<double>"


def _local_words(rows: list, offsets: list[int]) -> tuple:
    """(docs, sizes, local tokens, global number, count) of a block from its own row, its word requests and the answers."""
    head = next(r for r in rows if r.kind == 0)
    asked = {r.part: unpack(r.words) for r in rows if r.kind == 1}
    answered = {r.part: (unpack(r.numbers), unpack(r.counts)) for r in rows if r.kind == 2}
    words = np.concatenate([asked[p] for p in sorted(asked)])
    numbers = np.concatenate([np.where(answered[p][0] == UNKNOWN_ID, UNKNOWN_ID, answered[p][0].astype(np.uint64) + np.uint64(offsets[p])) for p in sorted(asked)])
    counts = np.concatenate([answered[p][1] for p in sorted(asked)])
    order = np.argsort(words)
    return unpack(head.docs), unpack(head.sizes).astype(np.int64), unpack(head.tokens), numbers[order], counts[order]


def _pair_keys(sizes, tokens, numbers, starts) -> np.ndarray:
    """First word's number (or the start mark) and second word's number of each token, as one integer."""
    second = numbers[tokens]
    first = np.empty_like(second)
    first[1:] = second[:-1]
    first[starts] = START_ID
    return first << np.uint64(32) | second


def pair_parts(first: np.ndarray, second: np.ndarray, salted: np.ndarray, parts: int) -> np.ndarray:
    salt = np.where(salted, second % np.uint64(SALTS), np.uint64(0))
    return (spread(first * np.uint64(SALTS) + salt) % np.uint64(parts)).astype(np.int64)


def is_salted(first: np.ndarray, numbers: np.ndarray, counts: np.ndarray, above: int) -> np.ndarray:
    """Whether a first word's followers are spread over salts; numbers and counts are those of the block's words."""
    return (first == START_ID) | (_count_of(first, numbers, counts) > above)


def _count_of(wanted: np.ndarray, numbers: np.ndarray, counts: np.ndarray) -> np.ndarray:
    by_number = np.argsort(numbers)
    return counts[by_number][np.minimum(np.searchsorted(numbers[by_number], wanted), len(numbers) - 1)]


def _ask_pairs(offsets: list[int], parts: int, above: int):
    def answer(rows: list) -> list[tuple]:
        docs, sizes, tokens, numbers, counts = _local_words(rows, offsets)
        ends = np.cumsum(sizes)
        starts = ends - sizes
        keys = _pair_keys(sizes, tokens, numbers, starts)
        training = np.repeat(np.array([not held_out(None if d == np.iinfo(np.int64).min else d) for d in docs.tolist()]), sizes)
        of = {}
        unique, where = np.unique(keys, return_inverse=True)
        own = np.bincount(where[training], minlength=len(unique)).astype(np.uint32)
        first, second = unique >> np.uint64(32), unique & np.uint64(0xFFFFFFFF)
        use = (first != UNKNOWN_ID) & (second != UNKNOWN_ID)
        # a first word followed by unknown words only asks for its followers' statistics, with no pair
        lone = np.setdiff1d(first[first != UNKNOWN_ID], first[use])
        lone = lone[~is_salted(lone, numbers, counts, above)]
        lone_part = pair_parts(lone, lone, np.zeros(len(lone), bool), parts)
        unique, own, first, second = unique[use], own[use], first[use], second[use]
        salted = is_salted(first, numbers, counts, above)
        part = pair_parts(first, second, salted, parts)
        second_counts = _count_of(second, numbers, counts)
        for p in np.unique(np.concatenate([part, lone_part])):
            m = part == p
            f, at, width = np.unique(first[m], return_index=True, return_counts=True)
            more = lone[lone_part == p]
            flags = np.concatenate([salted[m][at].astype(np.uint8), np.zeros(len(more), np.uint8)])
            f, width = np.concatenate([f, more]), np.concatenate([width, np.zeros(len(more), width.dtype)])
            order = np.argsort(f)
            f, width, flags = f[order], width[order], flags[order]
            of[int(p)] = (rows[0].block, int(p), pack(f.astype(np.uint32)), pack(flags), pack(width.astype(np.uint32)), pack(second[m].astype(np.uint32)), pack(own[m]), pack(second_counts[m]))
        return list(of.values())

    return answer


def _pair_table(unigrams: Unigrams):
    def answer(rows: list) -> list[tuple]:
        """Requests of one pair partition -> for each block its pairs' training counts, and followers by count and unigram mass of its first words."""
        firsts, widths = [unpack(r.first) for r in rows], [unpack(r.width) for r in rows]
        keys = [np.repeat(f.astype(np.uint64), w) << np.uint64(32) | unpack(r.second).astype(np.uint64) for r, f, w in zip(rows, firsts, widths, strict=True)]
        unique, at = np.unique(np.concatenate(keys), return_inverse=True)
        total = np.bincount(at, weights=np.concatenate([unpack(r.counts) for r in rows])).astype(np.int64)
        second_counts = np.zeros(len(unique), np.uint64)
        second_counts[at] = np.concatenate([unpack(r.second_counts) for r in rows])
        share = np.where(total > 0, unigrams.share(second_counts), 0.0)
        heads, begin = np.unique(unique >> np.uint64(32), return_index=True)
        followers = np.stack([np.add.reduceat((total == r).astype(np.int64), begin) for r in range(1, CUTOFF + 1)] + [np.add.reduceat(np.where(total > CUTOFF, total, 0), begin)], axis=1).astype(np.uint64)
        mass = np.add.reduceat(share, begin)
        spread_out = np.zeros(len(heads), bool)
        for r, f in zip(rows, firsts, strict=True):
            spread_out[np.searchsorted(heads, f.astype(np.uint64))] |= unpack(r.salted).astype(bool)
        part_of_head = np.column_stack([heads, followers, mass])[spread_out]
        out, i = [], 0
        for r, f, k in zip(rows, firsts, keys, strict=True):
            own = np.searchsorted(heads, f.astype(np.uint64))
            out.append((r.block, r.part, pack(total[at[i : i + len(k)]].astype(np.uint32)), r.first, pack(np.ascontiguousarray(followers[own]).ravel()), pack(mass[own]), None, None))
            i += len(k)
        out[0] = (*out[0][:6], np.bincount(np.minimum(total, CUTOFF + 2), minlength=CUTOFF + 3).tolist(), part_of_head.ravel().tolist())
        return out

    return answer


def salted_heads(seen: DataFrame) -> np.ndarray:
    """Per salted first word, in order: number, followers by count, mass, summed over its partitions. At most one row for each `SALTED` training tokens, and the start mark."""
    width = CUTOFF + 3
    one = F.explode(F.transform(F.sequence(F.lit(1), F.size("salted"), F.lit(width)), lambda i: F.slice("salted", i, width))).alias("h")
    rows = seen.filter("size(salted) > 0").select(one).groupBy(F.col("h")[0].alias("first")).agg(*[F.sum(F.col("h")[i]).alias(f"x{i}") for i in range(1, width)]).orderBy("first")
    return np.array([tuple(r) for r in rows.collect()], float).reshape(-1, width)


SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _score(offsets: list[int], unigrams: Unigrams, pair_rates: list[int], parts: int, salted: np.ndarray, above: int):
    d = np.array([0.0, *discounts(pair_rates), 1.0])

    def answer(rows: list) -> list[tuple]:
        docs, sizes, tokens, numbers, counts = _local_words(rows, offsets)
        starts = np.cumsum(sizes) - sizes
        keys = _pair_keys(sizes, tokens, numbers, starts)
        unique = np.unique(keys)
        first, second = unique >> np.uint64(32), unique & np.uint64(0xFFFFFFFF)
        use = (first != UNKNOWN_ID) & (second != UNKNOWN_ID)
        heads = np.unique(first[first != UNKNOWN_ID])
        asked, first, second = unique[use], first[use], second[use]
        part = pair_parts(first, second, is_salted(first, numbers, counts, above), parts)
        seen = np.zeros(len(asked), np.int64)
        kept, mass = np.zeros((len(heads), CUTOFF + 1)), np.zeros(len(heads))
        for r in rows:
            if r.kind == 3:
                seen[part == r.part] = unpack(r.counts)
                at = np.searchsorted(heads, unpack(r.first).astype(np.uint64))
                kept[at] += unpack(r.followers).reshape(-1, CUTOFF + 1)
                mass[at] += unpack(r.mass)
        # salted first words: totals over all partitions, asked by this block or not
        at = np.searchsorted(salted[:, 0], heads)
        whole_table = np.zeros(len(heads), bool)
        whole_table[at < len(salted)] = salted[at[at < len(salted)], 0] == heads[at < len(salted)]
        kept[whole_table], mass[whole_table] = salted[at[whole_table], 1:-1], salted[at[whole_table], -1]
        r = np.arange(1, CUTOFF + 1)
        whole = kept[:, :CUTOFF] @ r + kept[:, CUTOFF]
        used = kept[:, :CUTOFF] @ (r * d[1 : CUTOFF + 1]) + kept[:, CUTOFF]
        # a context whose followers all are too frequent to be discounted gives up half a count
        used = np.where((whole > 0) & (used >= whole), whole - 0.5, used)
        with np.errstate(divide="ignore", invalid="ignore"):
            backoff = np.where(whole > 0, (1 - used / np.maximum(whole, 1)) / np.maximum(1 - mass, 1e-300), 1.0)
            fix = np.where(whole > 0, used / np.maximum(kept[:, :CUTOFF] @ (r * d[1 : CUTOFF + 1]) + kept[:, CUTOFF], 1e-300), 1.0)
        token_counts = counts[tokens]
        single = unigrams.share(token_counts)
        token_first = keys >> np.uint64(32)
        place = np.minimum(np.searchsorted(heads, token_first), max(len(heads) - 1, 0))
        known_head = (heads[place] == token_first) if len(heads) else np.zeros(len(keys), bool)
        share = single * np.where(known_head, backoff[place] if len(heads) else 1.0, 1.0)
        if len(asked):
            where = np.minimum(np.searchsorted(asked, keys), len(asked) - 1)
            n = np.where(asked[where] == keys, seen[where], 0)
            total = np.maximum(whole[place], 1)
            share = np.where(n > 0, fix[place] * d[np.minimum(n, CUTOFF + 1)] * n / total, share)
        logs = np.log10(np.maximum(share, 1e-300))
        base = np.log10((token_counts.astype(float) + 0.1) / (unigrams.total + 0.1 * (unigrams.known + 1)))
        sums = lambda x: np.add.reduceat(x, starts)
        none = np.iinfo(np.int64).min
        ids = docs.tolist()
        return [
            (i, held_out(None if i == none else i), int(n), int(k), unigrams.total, float(b), float(s))
            for i, n, k, b, s in zip(ids, sizes, sums((token_counts > 0).astype(np.int64)), sums(base), sums(logs), strict=True)
        ]

    return answer


def _by_block(answer, schema: str):
    """Rows sorted by block in, one block at a time to `answer`."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names, held = [c.split()[0] for c in schema.split(", ")], []
        for b in batches:
            for row in b.itertuples(index=False):
                if held and held[0].block != row.block:
                    yield pd.DataFrame(answer(held), columns=names)
                    held = []
                held.append(row)
        if held:
            yield pd.DataFrame(answer(held), columns=names)

    return run


COMMON = "block long, kind int, part int, docs binary, sizes binary, tokens binary, words binary, numbers binary, counts binary, first binary, followers binary, mass binary"


def _as_common(df: DataFrame, kind: int) -> DataFrame:
    have = set(df.columns)
    return df.select(*[F.lit(kind).alias("kind") if n == "kind" else F.col(n) if n in have else F.lit(None).cast(t).alias(n) for n, t in (c.split() for c in COMMON.split(", "))])


def score(docs: DataFrame, doc_id="doc_id", text="text") -> DataFrame:
    """Per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score."""
    parts = max(1, -(-docs.count() // DOCS_PER_PART))
    rows = docs.select(whole_id(doc_id).alias("doc_id"), F.col(text).alias("text"))
    blocks = stash(rows.mapInPandas(_blocks(parts), BLOCKS), "katz-blocks")
    heads, requests = blocks.filter("part < 0").select("block", "part", "docs", "sizes", "tokens"), blocks.filter("part >= 0").select("block", "part", "words", "counts")
    answers = stash(requests.repartition(parts, "part").sortWithinPartitions("part").mapInPandas(_by_part(_word_table, WORDS), WORDS), "katz-words")
    tally = answers.filter("rates is not null").select("part", "known", "total", "rates").collect()  # one row for each partition
    offsets, known = [0] * parts, 0
    for r in sorted(tally, key=lambda r: r["part"]):
        offsets[r["part"]] = known
        known += r["known"]
    if known >= UNKNOWN_ID:
        raise ValueError("more than 2^32 - 2 distinct training words; word numbers need 64 bits")
    unigrams = Unigrams(known, sum(r["total"] for r in tally), [sum(x) for x in zip(*[r["rates"] for r in tally], strict=True)] or [0] * (CUTOFF + 3))
    # block state, word requests without counts, and answers meet by block
    state = _as_common(heads, 0).unionByName(_as_common(requests.drop("counts"), 1)).unionByName(_as_common(answers.select("block", "part", "numbers", "counts"), 2))
    pairs = state.repartition("block").sortWithinPartitions("block", "kind").mapInPandas(_by_block(_ask_pairs(offsets, parts, SALTED), PAIRS), PAIRS)
    seen = stash(pairs.repartition(parts, "part").sortWithinPartitions("part").mapInPandas(_by_part(_pair_table(unigrams), SEEN), SEEN), "katz-pairs")
    rates = [sum(x) for x in zip(*[r["rates"] for r in seen.filter("rates is not null").select("rates").collect()], strict=True)] or [0] * (CUTOFF + 3)
    everything = state.unionByName(_as_common(seen.select("block", "part", "counts", "first", "followers", "mass"), 3))
    scored = everything.repartition("block").sortWithinPartitions("block", "kind").mapInPandas(_by_block(_score(offsets, unigrams, rates, parts, salted_heads(seen), SALTED), SCORES), SCORES)
    return null_again(scored)
