"""Line dedup by a segment-partition edit join (DataFrame functions only).

Every line with a word takes part. Equal lines (outer white space apart) meet by a 128-bit hash; lines of `least` characters or more also
by edit distance. A distinct line is cut into threshold + 1 even segments: if two lines are within the threshold, some segment of the
shorter one stands unchanged in the other, at a place that its length bounds. Every line therefore offers its segments under (length,
segment number, text) and looks up those substrings of itself that could be a segment of an equally long or shorter line. Lines that
share a lookup are verified by banded bit-parallel edit distance, 2 * threshold + 1 diagonals in one integer.

Under a segment with more than `MEETINGS` pairs (threshold 1) no pairs are formed. What the lines have beside the segment is cut again, into
`CUTS` pieces: one edit falls into one piece, so two lines agree in all the text before and after it, and meet under the
hash of that. Pieces shrink by a factor of `CUTS` with each round until one character is left; then a line needs only the
earliest one it meets to know whether any comes before it, and that one pair is verified. So a segment shared by any number of lines costs each of them a few rows a round, whatever their
length. Larger thresholds, which production does not use, form the pairs. Keys shared by many lines are salted.

Only line hashes travel until candidates are known; texts of candidate lines are fetched last. Of the documents only those travel that
a bitmap of the wanted ones lets through.

A line is removed if it, or a line within the threshold of it, occurs earlier (by doc_id, then place); all are judged on the
input. Defined results: null text stays null; blank lines always stay; rows equal in id and text are one
document; a null doc_id comes first; an empty table gives no rows; other columns are kept as they are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, bind, stash, with_maybe

#: Characters of a line from which on it is also compared by edit distance.
LEAST = 20
THRESHOLD = 1
MEETINGS = 64
CUTS = 16
SALTS = 8
IDS = ("k1", "k2")


def edit_distance_within(a: Column, b: Column, limit: int) -> Column:
    """Whether the edit distance of two texts longer than `limit` is at most `limit`: Hyyrö's diagonal band as bits of one integer."""
    top = 2 * limit
    mask = (1 << (top + 1)) - 1
    start = F.struct(F.lit(((1 << (limit + 1)) - 1) << limit).cast("long").alias("vp"), F.lit(0).cast("long").alias("vn"), F.lit(limit).alias("d"))

    def run(both: Column) -> Column:
        n = F.size(both["a"])

        def step(acc: Column, i: Column) -> Column:
            equal = F.lit(0).cast("long")
            for bit in range(top + 1):
                equal = equal + F.when(F.coalesce(F.get(both["a"], i - limit + bit) == F.get(both["b"], i), F.lit(False)), F.lit(1 << bit)).otherwise(F.lit(0))

            def moved(m: Column) -> Column:
                vp, vn = acc["vp"], acc["vn"]
                d0 = m.bitwiseAND(vp).__add__(vp).bitwiseXOR(vp).bitwiseOR(m).bitwiseOR(vn).bitwiseAND(F.lit(mask))

                def next_(z: Column) -> Column:
                    hp = vn.bitwiseOR(F.bitwise_not(z.bitwiseOR(vp))).bitwiseAND(F.lit(mask))
                    hn = z.bitwiseAND(vp)
                    half = F.shiftright(z, 1)
                    here = F.lit(top - 1) - (i - (n - limit))
                    below = F.expr("0")
                    for k in range(top):
                        side = F.shiftright(hp, k).bitwiseAND(F.lit(1)) - F.shiftright(hn, k).bitwiseAND(F.lit(1))
                        below = F.when(here == k, side).otherwise(below)
                    d = acc["d"] + F.when(i < n - limit, F.lit(1) - F.shiftright(z, top).bitwiseAND(F.lit(1))).otherwise(below).cast("int")
                    return F.struct(hn.bitwiseOR(F.bitwise_not(half.bitwiseOR(hp))).bitwiseAND(F.lit(mask)).alias("vp"), half.bitwiseAND(hp).alias("vn"), d.alias("d"))

                return bind(d0, next_)

            return bind(equal, moved)

        return F.aggregate(F.sequence(F.lit(0), F.size(both["b"]) - 1), start, step)["d"] <= limit

    chars = F.struct(F.split(a, "").alias("a"), F.split(b, "").alias("b"))
    return (F.abs(F.length(a) - F.length(b)) <= limit) & bind(chars, run)


def keys(line: Column, limit: int) -> tuple[Column, Column]:
    """(keys offered, keys looked up in shorter lines only), with segment numbers: hashes of length, segment number and text."""
    parts = limit + 1
    n = F.length(line)

    def begin(length: Column, i: int) -> tuple[Column, Column]:
        """1-based start and size of segment i (from 0) of a line of this length."""
        q, r = F.expr("1").cast("int") * F.floor(length / parts).cast("int"), length % parts
        later = F.greatest(F.lit(i) - (F.lit(parts) - r), F.lit(0))
        return q * i + later + 1, q + F.when(F.lit(i) >= F.lit(parts) - r, 1).otherwise(0)

    def key(length: Column, i: int, at: Column, size: Column) -> Column:
        return F.struct(F.xxhash64(length, F.lit(i), F.substring(line, at, size)).alias("key"), F.lit(i).alias("part"))

    offered = []
    for i in range(parts):
        at, size = begin(n, i)
        offered.append(key(n, i, at, size))
    looked = []
    for shorter in range(0, limit + 1):
        length = n - shorter
        for i in range(parts):
            at, size = begin(length, i)
            low, high = max(-i, shorter - (limit - i)), min(i, shorter + (limit - i))
            for move in range(low, high + 1):
                if shorter or move:
                    looked.append(key(length, i, at + move, size))
    return F.array(*offered), F.array(*looked)


def occurrences(docs: DataFrame) -> DataFrame:
    """doc, th (hash of the text), place, line of every line with a word."""
    rows = docs.select(F.col("doc_id").alias("doc"), F.xxhash64("text").alias("th"), F.posexplode(F.split("text", "\n")).alias("place", "line"))
    return rows.withColumn("line", F.btrim("line", F.lit(SPACES))).filter("line != ''")


def texts_of(wanted: DataFrame, docs: DataFrame) -> DataFrame:
    """k1, k2, line of the wanted lines (k1, k2, first), read from the documents that hold their first occurrence."""
    wanted = stash(wanted, "line-wanted")
    places = wanted.groupBy(F.col("first.doc").alias("w_doc"), F.col("first.th").alias("w_th")).agg(F.collect_list(F.struct(F.col("first.place").alias("place"), *IDS)).alias("ws"))
    held = with_maybe(docs.select("doc_id", "text", F.xxhash64("text").alias("th")), F.xxhash64("doc_id", "th"), wanted, F.xxhash64("first.doc", "first.th")).filter("maybe").drop("maybe")
    rows = held.join(places, F.col("doc_id").eqNullSafe(F.col("w_doc")) & (F.col("th") == F.col("w_th")))
    return rows.select(F.split("text", "\n").alias("ls"), F.explode("ws").alias("w")).select("w.k1", "w.k2", F.btrim(F.get("ls", F.col("w.place")), F.lit(SPACES)).alias("line")).dropDuplicates([*IDS])


def with_salted(rows: DataFrame, table: DataFrame, on: str) -> DataFrame:
    """Join of rows, many of which may share a key, with one row for each key."""
    salted = table.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return rows.withColumn("salt", F.pmod("k1", F.lit(SALTS))).join(salted, [on, "salt"]).drop("salt")


def met(rows: DataFrame) -> DataFrame:
    """The rows (key, own, k1, ...) whose key both is offered and has another row, with n_own and n_all."""
    counts = rows.groupBy("key").agg(F.sum(F.col("own").cast("long")).alias("n_own"), F.count(F.lit(1)).alias("n_all")).filter("n_own >= 1 and n_all >= 2")
    return with_salted(rows, counts, "key")


def cut_again(rows: DataFrame) -> DataFrame:
    """Each row's rest (that of a line which looks up has one character more) cut in `CUTS` pieces: a key for the text around each, and the piece as the new rest."""
    m = F.length("rest") - F.when(F.col("own"), 0).otherwise(1)

    def pieces(b: Column) -> Column:
        n, more = b["m"], F.length(b["rest"]) - b["m"]
        cuts = F.least(F.lit(CUTS), n)

        def one(i: Column) -> Column:
            start, end = F.floor(i * n / cuts).cast("int"), F.floor((i + 1) * n / cuts).cast("int")
            around = F.xxhash64(b["key"], n, i, F.substring(b["rest"], F.lit(1), start), F.substring(b["rest"], end + more + 1, n))
            return F.struct(around.alias("key"), F.substring(b["rest"], start + 1, end - start + more).alias("rest"))

        return F.transform(F.sequence(F.lit(0), cuts - 1), one)

    return rows.select(*IDS, "first", "own", F.inline(bind(F.struct(F.col("key"), F.col("rest"), m.cast("int").alias("m")), pieces)))


def earliest_met(rows: DataFrame) -> DataFrame:
    """Candidate pairs (e_, l_) of rows with one character left: each line with the earliest one it meets before it.

    Lines of equal length then differ in that character only; a longer one has two left, one of which must be the shorter one's."""
    alike = F.struct(F.xxhash64("key", F.lit(-1)).alias("key"), F.lit(True).alias("same"))
    by_char = F.transform(F.array_distinct(F.split("rest", "")), lambda c: F.struct(F.xxhash64("key", c).alias("key"), F.lit(False).alias("same")))
    ends = rows.withColumn("at", F.when(F.col("own"), F.array_append(by_char, alike)).otherwise(by_char)).select(*IDS, "first", "own", F.inline("at"))
    line = F.struct("first", *IDS)
    least = ends.groupBy("key").agg(F.min(F.when(F.col("own"), line)).alias("short"), F.min(F.when(~F.col("own"), line)).alias("long"))
    e = F.when(F.col("same") | ~F.col("own"), F.col("short")).otherwise(F.col("long"))
    pairs = with_salted(ends, least, "key").withColumn("e", e).filter(F.col("e.first") < F.col("first"))
    return pairs.select(*[F.col(f"e.{c}").alias(f"e_{c}") for c in (*IDS, "first")], *[F.col(c).alias(f"l_{c}") for c in (*IDS, "first")])


def without_pairs(hot: DataFrame, docs: DataFrame) -> DataFrame | None:
    """Candidate pairs of the lines under segments that many share (key, part, own, k1, k2, first), without forming all of them."""
    lines = texts_of(hot.select(*IDS, "first").dropDuplicates([*IDS]), docs)
    half = F.floor((F.length("line") - F.when(F.col("own"), 0).otherwise(1)) / 2).cast("int")
    beside = F.when(F.col("part") == 0, F.substring(F.col("line"), half + 1, F.length("line"))).otherwise(F.substring(F.col("line"), F.lit(1), half + F.when(F.col("own"), 0).otherwise(1)))
    rows = stash(hot.join(lines, [*IDS]).select(*IDS, "first", "own", "key", beside.alias("rest")), "line-rests")
    out = None
    while not rows.isEmpty():
        # the pieces are read twice, for their keys' counts and for themselves
        rows = stash(met(stash(cut_again(rows), "line-cuts")).drop("n_own", "n_all"), "line-rests")
        short = F.length("rest") <= F.when(F.col("own"), 1).otherwise(2)
        found = earliest_met(rows.filter(short))
        out = found if out is None else out.unionByName(found)
        rows = rows.filter(~short)
    return out


def near_earlier(distinct: DataFrame, docs: DataFrame, limit: int) -> DataFrame:
    """k1, k2 of the distinct lines (k1, k2, first, offered, looked) within `limit` edits of a line that occurs earlier."""
    offered = distinct.select(*IDS, F.inline("offered"), F.lit(True).alias("own"))
    looked = distinct.select(*IDS, F.inline("looked"), F.lit(False).alias("own"))
    meeting = stash(met(offered.unionAll(looked)).join(distinct.select(*IDS, "first"), [*IDS]), "line-keys")
    many = F.col("n_own") * F.col("n_all") > MEETINGS if limit == 1 else F.lit(False)
    line = lambda side: [F.col(c).alias(f"{side}_{c}") for c in (*IDS, "first")]
    cold = meeting.filter(~many)
    pairs = cold.filter("own").select("key", *line("a")).join(cold.select("key", *line("b")), "key").filter((F.col("a_k1") != F.col("b_k1")) | (F.col("a_k2") != F.col("b_k2")))
    early = F.col("a_first") < F.col("b_first")
    ordered = [F.when(early if s == "e" else ~early, F.col(f"a_{c}")).otherwise(F.col(f"b_{c}")).alias(f"{s}_{c}") for s in "el" for c in (*IDS, "first")]
    candidates = pairs.select(*ordered)
    more = without_pairs(meeting.filter(many), docs) if limit == 1 else None
    candidates = candidates if more is None else candidates.unionByName(more)
    candidates = stash(candidates.dropDuplicates(["e_k1", "e_k2", "l_k1", "l_k2"]), "line-pairs")
    side = lambda s: candidates.select(*[F.col(f"{s}_{c}").alias(c) for c in (*IDS, "first")])
    text = stash(texts_of(side("e").unionAll(side("l")).dropDuplicates([*IDS]), docs), "line-texts")
    one = text.select(F.col("k1").alias("e_k1"), F.col("k2").alias("e_k2"), F.col("line").alias("e_line"))
    two = text.select(F.col("k1").alias("l_k1"), F.col("k2").alias("l_k2"), F.col("line").alias("l_line"))
    judged = candidates.join(one, ["e_k1", "e_k2"]).join(two, ["l_k1", "l_k2"]).filter(edit_distance_within(F.col("e_line"), F.col("l_line"), limit))
    return judged.select(F.col("l_k1").alias("k1"), F.col("l_k2").alias("k2")).distinct()


def removals(docs: DataFrame, limit: int = THRESHOLD, least: int = LEAST) -> DataFrame:
    """doc, th, places: the lines to remove from each document that loses any."""
    own, looked = keys(F.col("line"), limit)
    long = F.length("line") >= least
    hashed = occurrences(docs).select("doc", "th", "place", F.xxhash64("line").alias("k1"), F.xxhash64(F.lit("second"), "line").alias("k2"), F.when(long, own).alias("offered"), F.when(long, looked).alias("looked"))
    hashed = stash(hashed, "line-hashes")
    one = [F.min(F.struct("doc", "th", "place")).alias("first"), F.first("offered").alias("offered"), F.first("looked").alias("looked"), F.count(F.lit(1)).alias("n")]
    distinct = stash(hashed.groupBy(*IDS).agg(*one), "line-distinct")
    near = near_earlier(distinct.filter("offered is not null").select(*IDS, "first", "offered", "looked"), docs, limit).withColumn("near", F.lit(True))
    verdict = distinct.select(*IDS, "first", "n").join(near, [*IDS], "left").filter("n > 1 or near").select(*IDS, "first", F.coalesce("near", F.lit(False)).alias("near"))
    hits = with_salted_ids(hashed.select("doc", "th", "place", *IDS), verdict)
    later = F.struct("doc", "th", "place") > F.col("first")
    return hits.filter(F.col("near") | later).groupBy("doc", "th").agg(F.collect_set("place").alias("places"))


def with_salted_ids(rows: DataFrame, table: DataFrame) -> DataFrame:
    """Occurrences of lines, one of which may be a third of all, joined with one row for each line."""
    salted = table.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return rows.withColumn("salt", F.pmod(F.xxhash64("doc", "place"), F.lit(SALTS))).join(salted, [*IDS, "salt"]).drop("salt")


def deduplicated(docs: DataFrame, limit: int = THRESHOLD, least: int = LEAST) -> DataFrame:
    """The documents without their repeated lines, and how many lines each lost; columns as they were plus n_removed_lines."""
    gone = stash(removals(docs.select("doc_id", "text"), limit, least), "line-removals")
    beside = F.struct(*[c for c in docs.columns if c != "text"]).alias("whole_row")
    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("gone_hash"), beside)
    rows = with_maybe(rows, F.xxhash64("doc_id", "gone_hash"), gone, F.xxhash64("doc", "th"))
    gone = gone.select(F.col("doc").alias("gone_doc"), F.col("th").alias("gone_th"), F.col("places").alias("gone_places"))
    joined = rows.filter("maybe").join(gone, F.col("doc_id").eqNullSafe(F.col("gone_doc")) & (F.col("gone_hash") == F.col("gone_th")), "left")
    joined = joined.unionByName(rows.filter("not maybe"), allowMissingColumns=True)
    stays = lambda b: F.array_except(F.sequence(F.lit(0), F.size(b["ls"]) - 1), b["ps"])
    drops = bind(F.struct(F.split(F.col("text"), "\n").alias("ls"), F.col("gone_places").alias("ps")), lambda b: F.array_join(F.transform(stays(b), lambda i: F.get(b["ls"], i)), "\n"))
    text = F.when(F.col("gone_places").isNull(), F.col("text")).otherwise(drops)
    return joined.select(*[text.alias("text") if c == "text" else F.col(f"whole_row.{c}").alias(c) for c in docs.columns], F.coalesce(F.size("gone_places"), F.lit(0)).alias("n_removed_lines"))


def digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_removed, kept_sha256 of every document."""
    out = deduplicated(docs.select("doc_id", "text"))
    return out.select("doc_id", F.col("n_removed_lines").cast("long").alias("n_removed"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
