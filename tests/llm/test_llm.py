"""Training-data operators against brute force on a small table of hard cases and on the smallest given tables."""

from __future__ import annotations

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from sourcewise.llm import katz, knn, lines, mixing, packing, pages, pii, quality, simhash, substrings

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h long, size long, bucket string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def passage(seed, n):
    rng = random.Random(seed)
    return " ".join("".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 8))) for _ in range(n))


def texts():
    p = passage(1, 120)
    near = p.split(" ")
    near[60] = "changed"
    long = passage(2, 3000)
    return [
        None, "", " \t\n", "one", "one two", "one two three", p, p, " ".join(near), "Start here. " + p + " and after it", p + "\n" + p, long, long[:9000],
        "write to joe.x@mail.example.org or (555) 123-4567, host 10.0.0.1 and 999.1.1.1.1, card 4111 1111 1111 1111 tel +49 30 1234567", "a@b.c_d@e.f x" + "1." * 50 + "1",
        "mail ann [at] example [dot] org now", "same line that repeats here\nsame line that repeats here\nother words", "same line that repeats herf\nunlike anything else in this table", "*** ### $$$ %%%",
        "w " * 200, "\x0b\x0cx\x85y z", "<|endoftext|> don't İstanbul ÉCOLE ﬁ é",
    ]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, ["en", "de", None][i % 3], ["a", "b", "c", None][i % 4], 0, 5, 6, "x") for i, t in enumerate(texts())]
    rows += [rows[7], (None, "no id at all", "en", "a", 1, 1, 1, "y")]
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_empty_tables(spark, empty):
    assert pii.digest(empty).count() == 0 and mixing.mix(empty).count() == 0 and mixing.mixed_rows(empty).count() == 0
    assert quality.quality(empty).count() == 0 and quality.rejecting(empty).count() == 0 and simhash.digest(empty).count() == 0
    assert packing.pack(empty).count() == 0 and lines.digest(empty).count() == 0 and substrings.digest(empty).count() == 0 and katz.score(empty).count() == 0
    vectors = knn.integer_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>"))
    assert knn.top_k(vectors, vectors).count() == 0
    assert pages.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def luhn(d):
    s = 0
    for i, c in enumerate(reversed(d)):
        x = int(c) * (1 + i % 2)
        s += x - 9 * (x > 9)
    return s % 10 == 0


def base_spans(t):
    out = []
    for kind, rx in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
        for m in re.finditer(rx, t):
            d = re.sub("[^0-9]", "", m[0])
            good = {"email": True, "ip": kind != "ip" or all(int(x) <= 255 for x in m[0].split(".")), "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if good:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_personal_data(docs):
    got = by_id(pii.digest(docs))
    for i, t in enumerate(texts()):
        want = base_spans(t or "")
        assert got[i]["base_sha256"] == hashlib.sha256(",".join(want).encode()).hexdigest(), i
        assert set(want) <= set(got[i]["spans"].split(",")) | {""}


def test_reliabilities_favour_the_better_labeler():
    patterns = [(0, False, (0, 1, 1, 1, 0), 50), (0, True, (0, 1, 1, 1, 0), 30), (0, True, (0, -1, 0, 0, -1), 40), (0, True, (0, 1, 1, 0, 0), 5), (0, True, (0, -1, 1, 0, 0), 9), (5, True, (1, 1, 0, 1, 0), 9), (5, True, (1, 1, 0, 0, -1), 2)]
    _, _, belief = pii.estimate(patterns)
    offset, weight = pii.fit_classifier(patterns, belief)
    z = [pii.evidence(offset, weight, k, v) for k, _, v, _ in patterns]
    assert belief[0] == 1 and belief[1] > 0.9 > 0.5 > belief[2] and [x > 0 for x in z] == [True, True, False, True, False, True, False]


def test_substrings(docs):
    first, split = {}, {}
    for i, t in enumerate(texts()):
        split[i] = (t or "").encode().split()
        for s in range(len(split[i]) - 49):
            first.setdefault(tuple(split[i][s : s + 50]), i)
    got = by_id(substrings.digest(docs))
    assert got[None]["n_removed"] == 0
    for i, ws in split.items():
        gone = set()
        for s in range(len(ws) - 49):
            if first[tuple(ws[s : s + 50])] < i:
                gone.update(range(s, s + 50))
        kept = b" ".join(w for j, w in enumerate(ws) if j not in gone)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (len(ws), len(gone), hashlib.sha256(kept).hexdigest()), i


def test_substrings_hot_anchors_agree(docs, monkeypatch):
    want = sorted(tuple(r) for r in substrings.digest(docs.filter("doc_id is not null")).collect())
    monkeypatch.setattr(substrings, "HOT", 1)
    assert sorted(tuple(r) for r in substrings.digest(docs.filter("doc_id is not null")).collect()) == want


def test_mixing(docs):
    rows = mixing.mix(docs).collect()
    size, target = defaultdict(int), {}
    for r in rows:
        size[r["source"]] += r["size"]
        target[r["source"]] = r["target"]
    assert all(r["size"] == len(WORD.findall(t or "")) for t in texts() for r in rows if r["doc_id"] == texts().index(t))
    left, weight, open_ = 1.5 * sum(size.values()), {}, []
    for i, s in enumerate(sorted(size, key=lambda s: (s is None, s or ""))):
        weight[s] = (5, 2, 1)[i % 3]
        open_.append(s)
    want = {}
    while True:
        total = sum(weight[s] for s in open_)
        over = [s for s in open_ if left * weight[s] / total > 2 * size[s]]
        if not over:
            break
        for s in over:
            want[s] = 2 * size[s]
        left -= sum(2 * size[s] for s in over)
        open_ = [s for s in open_ if s not in over]
    want |= {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
    assert target == pytest.approx(want)
    assert sorted(map(tuple, rows), key=str) == sorted(map(tuple, mixing.mix(docs).collect()), key=str)
    repeated = mixing.mixed_rows(docs)
    assert repeated.columns == docs.columns and repeated.count() == sum(r["times"] for r in rows)


def test_bit_parallel_distance(spark):
    rng = random.Random(1)
    pairs = []
    for _ in range(150):
        a = "".join(rng.choice("ab") for _ in range(rng.randint(5, 14)))
        b = list(a)
        for _ in range(rng.randint(0, 4)):
            k = rng.randrange(len(b) + 1)
            rng.choice([lambda k=k: b.insert(k, rng.choice("ab")), lambda k=k: b.pop(min(k, len(b) - 1)) if len(b) > 4 else None, lambda k=k: b.__setitem__(min(k, len(b) - 1), rng.choice("ab"))])()
        pairs.append((a, "".join(b)))
    df = spark.createDataFrame(pairs, "a string, b string")
    for limit in (1, 2, 3):
        rows = df.select(lines.edit_distance_within(F.col("a"), F.col("b"), limit).alias("x"), (F.levenshtein("a", "b") <= limit).alias("y")).collect()
        assert all(r["x"] == r["y"] for r in rows)


def test_topk(spark):
    rng = np.random.default_rng(2)
    rows = [(i, rng.normal(size=8).round(2).tolist()) for i in range(400)] + [(400, None), (450, [float("nan")] * 8), (451, [None] * 8), (500, [1.0] * 8)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    good = [(i, np.floor(np.array(v, np.float32).astype(float) * 256)) for i, v in rows if v and v[0] is not None and v[0] == v[0]]
    vectors = knn.integer_vectors(table)
    got = defaultdict(list)
    for r in knn.top_k(vectors, vectors.filter("vec_id % 50 = 0"), 5, shard_rows=90).collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    for i, q in good:
        if i % 50 == 0:
            best = sorted((-int(v @ q), j) for j, v in good if j != i)[:5]
            assert sorted(got[i]) == [(n + 1, j, -s) for n, (s, j) in enumerate(best)]
    assert set(got) == {i for i, _ in good if i % 50 == 0}


def test_pages():
    rng = random.Random(6)
    field = pages.train()
    rng = random.Random(7)
    wrong = total = 0
    for _ in range(60):
        b, y = pages.template_page(rng)
        wrong += sum(p != q for p, q in zip(field.decode(pages.page_features(b)), y, strict=True))
        total += len(y)
    assert wrong <= 0.05 * total
    assert pages.main_text(None, field) == pages.main_text("", field) == ""
    page = "<nav><a href=x>Home</a></nav><article><h1>A &amp; B</h1><p>First  one\n here.<p>Second &lt;one&gt; here.<div class='ad'>Buy now</div></article><footer>&copy; me"
    assert pages.main_text(page, field) == "A & B\nFirst one here.\nSecond <one> here."


def test_quality(docs):
    got = by_id(quality.quality(docs))
    for i, t in enumerate(texts()):
        ws, windows, covered, seen, dup = WORD.findall(t or ""), defaultdict(list), set(), set(), 0
        for s in range(len(ws) - 4):
            windows[tuple(ws[s : s + 5])].append(s)
        for at in windows.values():
            if len(at) > 1:
                covered.update(x for s in at for x in range(s, s + 5))
        for x in (t or "").split("\n"):
            if WORD.search(x):
                dup += x in seen
                seen.add(x)
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_dup_lines"], r["n_repeat_words"]) == (len(ws), sum(map(len, ws)), dup, len(covered)), i
        assert r["n_symbols"] == sum(c in "#*$%&|<>" for c in t or "")
        assert r["base_failed"] == (len(ws) < 10 or 100 * len(covered) > 20 * len(ws)) and not (r["base_failed"] and r["kept"])
    kept = quality.rejecting(docs)
    assert kept.columns == docs.columns and kept.count() == sum(r["kept"] for r in quality.quality(docs).collect())


def test_packing(docs):
    from tokenizers import Tokenizer

    real = Tokenizer.from_file(packing.vocabulary())
    rows = packing.pack(docs, capacity=64).collect()
    parts, tokens = defaultdict(list), 0
    for r in rows:
        parts[r["doc_id"]].append(r)
    for i, t in enumerate(texts()):
        ids = np.array([*real.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        own = sorted({(r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in parts[i]})
        assert own == [(n, s, len(ids[s : s + 64]), zlib.crc32(ids[s : s + 64].tobytes())) for n, s in enumerate(range(0, len(ids), 64))], i
    places = defaultdict(list)
    for r in rows:
        places[r["sequence_id"]].append((r["offset"], r["length"]))
        tokens += r["length"]
    for own in places.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 64
    assert len(places) <= 1.05 * math.ceil(tokens / 64) + 1


def test_golay_code():
    v = np.arange(0, 1 << 23, 9973, dtype=np.uint32)
    keys = simhash.segment_keys(v)
    for bit in range(23):
        other = simhash.segment_keys(v ^ np.uint32(1 << bit))
        assert all(set(a) & set(b) for a, b in zip(keys.tolist(), other.tolist(), strict=True))


def test_simhash(docs, spark):
    got = by_id(simhash.digest(docs))
    fps = {i: simhash.fingerprint(t) for i, t in enumerate(texts())}
    assert all(int(got[i]["fingerprint"], 16) == f for i, f in fps.items()) and fps[0] == fps[1] == fps[2] == 0
    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 63, 12, dtype=np.int64)
    many = {int(b) ^ int(sum(1 << int(x) for x in rng.choice(62, rng.integers(0, 6), replace=False))) for b in base for _ in range(40)}
    links = simhash.links(spark.createDataFrame([(x,) for x in many], "fp long"))
    root = {x: x for x in many}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in many:
        for b in many:
            if a < b and bin((a ^ b) & ((1 << 64) - 1)).count("1") <= 3:
                root[max(find(a), find(b))] = min(find(a), find(b))
    roots = {r["node"]: r["root"] for r in simhash.components(links).collect()}
    assert all(roots.get(x, x) == find(x) for x in many)
    kept = simhash.deduplicated(docs)
    assert kept.columns == docs.columns and kept.count() == len({r["component_id"] for r in simhash.digest(docs).collect()})


def test_katz_of_repeated_rows_and_null_ids(spark):
    rows = [(1, "a b a c"), (1, "a b a c"), (None, "a b"), (2, None), (3, "")]
    got = sorted(((r["doc_id"], r["held_out"], r["n_tokens"], r["train_tokens"], r["score"]) for r in katz.score(spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, block int")).collect()), key=str)
    n = sum(len((t or "").split()) + 1 for i, t in rows if not katz.held_out(i))
    assert len(got) == 5 and all(r[3] == n and r[1] == katz.held_out(r[0]) and r[4] < 0 for r in got)
    assert len({r[1:] for r in got if r[0] == 1}) == 1 and len({r[2:] for r in got if r[0] in (2, 3)}) == 1


def test_katz(docs):
    got = by_id(katz.score(docs.filter("doc_id is not null").dropDuplicates(["doc_id"])))
    tokens = {i: [*(t or "").encode().lower().split(), 0] for i, t in enumerate(texts())}
    train = [i for i in tokens if zlib.crc32(str(i).encode()) % 10]
    one, two = Counter(), Counter()
    for i in train:
        one.update(tokens[i])
        two.update(zip([1, *tokens[i][:-1]], tokens[i], strict=True))
    n, v = sum(one.values()), len(one)
    rates = lambda c: [0, *[sum(x == r for x in c.values()) for r in range(1, 7)]]
    d1, d2 = ([0, *katz.discounts(rates(c)), 1.0] for c in (one, two))
    share = {w: d1[min(c, 6)] * c / n for w, c in one.items()}
    unknown = 1 - sum(share.values())
    after = defaultdict(dict)
    for (a, b), c in two.items():
        after[a][b] = c
    model = {}
    for a, f in after.items():
        whole, used = sum(f.values()), sum(d2[min(c, 6)] * c for c in f.values())
        fit = (whole - 0.5) / used if used >= whole else 1.0
        seen = {b: fit * d2[min(c, 6)] * c / whole for b, c in f.items()}
        weight = (1 - sum(seen.values())) / (1 - sum(share[b] for b in f))
        assert sum(seen.values()) + weight * (unknown + sum(p for w, p in share.items() if w not in f)) == pytest.approx(1)
        model[a] = (seen, weight)
    for i, ws in tokens.items():
        r = got[i]
        base = sum(math.log10((one[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws)
        total = 0.0
        for a, w in zip([1, *ws[:-1]], ws, strict=True):
            seen, weight = model.get(a, ({}, 1.0))
            total += math.log10(seen[w] if w in seen else weight * share.get(w, unknown))
        assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"]) == (len(ws), sum(w in one for w in ws), n, i not in train)
        assert r["base_score"] == pytest.approx(base) and r["score"] == pytest.approx(total)


def test_near_dedup_keeps_one_row_of_each_component(spark):
    a, b, c, d, e, f = (passage(i, 60) for i in range(11, 17))
    rows = [(None, a), (None, a), (None, b), (None, c), (7, a), (7, d), (8, d), (9, e), (9, f)]
    table = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = [(7, a), (None, b), (None, c), (7, d), (9, e), (9, f)]
    assert sorted(map(tuple, simhash.deduplicated(table).collect()), key=str) == sorted(want, key=str)


def katz_scores(spark, rows, blocks):
    table = spark.createDataFrame(rows, "doc_id long, text string").repartition(blocks)
    return {r["doc_id"]: r["score"] for r in katz.score(table).collect()}


def test_katz_totals_of_salted_words_are_whole(spark, monkeypatch):
    rng = random.Random(3)
    rows = [(i, " ".join(f"w{int(rng.paretovariate(0.6)) % 40}" for _ in range(rng.randint(1, 12)))) for i in range(60)]
    rows.append((next(i for i in range(60, 99) if not katz.held_out(i)), " ".join(f"w{i}" for i in range(40))))  # no word is unknown
    want = katz_scores(spark, rows, 1)
    monkeypatch.setattr(katz, "DOCS_PER_PART", 5)
    for above in (katz.SALTED, 8, 0):
        monkeypatch.setattr(katz, "SALTED", above)
        assert katz_scores(spark, rows, 15) == pytest.approx(want), above


def test_katz_first_word_followed_by_unknown_words_only(spark, monkeypatch):
    train, held = ([i for i in range(400) if katz.held_out(i) == x] for x in (False, True))
    rows = [(i, f"rare{i % 7} common common rare{i % 5}") for i in train[:40]]
    rows += [(i, f"rare{n} unseen{n}") for n, i in enumerate(held[:7])]
    want = katz_scores(spark, rows, 1)
    for docs_per_part in (katz.DOCS_PER_PART, 6):
        monkeypatch.setattr(katz, "DOCS_PER_PART", docs_per_part)
        assert katz_scores(spark, rows, 47) == pytest.approx(want)


def test_pipeline(spark):
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    for name, stage in cp.STAGES[:-1]:
        before = docs.count()
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == columns and (docs.count() <= before or name == "mixing"), name
    out = cp.STAGES[-1][1](spark, docs, sf)
    assert out.select("doc_id", "piece").distinct().count() <= out.count() and [n for n, _ in cp.STAGES] == ["quality", "line_dedup", "near_dedup", "mixing", "packing"]


def test_word_memo_equals_the_tokenizer(monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(packing, "MEMO_WORDS", 7)
    monkeypatch.setattr(packing, "BLOCK_CHARS", 40)
    letters = "".join(map(chr, range(0xC0, 0x100)))
    cases = ["", " ", "\n", letters, " ".join(letters), " ".join(f"{c}z zX{c}" for c in letters), "Don't a's. b&&& b,*** b 1,2 $ ... x.y, a  b\n\nÉté... <|endoftext|> </w> end</w>,", "é Å İx ﬁn 𝔘 ab c a\tb\r\nc ż Σς", "A! a! A a", *[f"Word{chr(97 + i)} again." for i in range(20)]]
    found, real = list(packing.WordTokenizer(packing.vocabulary()).batches(cases)), Tokenizer.from_file(packing.vocabulary())
    for text, ids in zip(cases, found, strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == real.encode(text, add_special_tokens=False).ids, text


def test_packing_workers_hold_a_bounded_memo(monkeypatch):
    letters = "abcdefghijklmnopqrst"

    def most(count, repeats):
        """Words and characters that a worker holds at most while it meets new words only."""
        encoder, words, characters = packing.WordTokenizer(packing.vocabulary()), 0, 0
        for _ in encoder.batches([" ".join("".join(letters[n // 20**k % 20] for k in range(5)) * repeats for n in range(at, at + 1000)) for at in range(0, count, 1000)]):
            words = max(words, len(encoder.memo) + len(encoder.older))
        for memo in (encoder.memo, encoder.older):
            characters += sum(map(len, memo))
        return words, characters

    assert most(500_000, 1)[0] <= 400_000
    monkeypatch.setattr(packing, "MEMO_CHARS", 100_000, raising=False)
    monkeypatch.setattr(packing, "BLOCK_CHARS", 50_000)
    assert most(10_000, 10)[1] <= 350_000


def test_packing_reads_slices_of_arrow_batches(spark):
    from tokenizers import Tokenizer

    real = Tokenizer.from_file(packing.vocabulary())
    texts = [None, "", *[f"Word{chr(97 + i % 26)} word{chr(97 + i % 26)}. {i} again!! é," * (i % 40) for i in range(300)]]
    table = spark.createDataFrame([(None if i % 50 == 7 else i, t) for i, t in enumerate(texts)], "doc_id long, text string").coalesce(1)
    got = Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in packing.pieces(table, context=100).collect())
    want = Counter()
    for i, t in enumerate(texts):
        ids = np.array([*real.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        want.update((None if i % 50 == 7 else i, n, s, len(ids[s : s + 100]), zlib.crc32(ids[s : s + 100].tobytes())) for n, s in enumerate(range(0, len(ids), 100)))
    assert got == want
