"""Personal data by weak supervision (DataFrame functions only).

Base labelers are four exact patterns with checks; what they find always stays. Proposers add spans of six kinds: spelled-out
mail addresses, IPv6, cards and local telephone numbers in other shapes, account numbers (IBAN) and secrets, that is long mixed
strings such as keys and tokens. On every span five labelers vote yes, no or nothing: shape, check (check digits, length, address
range, variety of characters), gazetteer (endings, calling codes, issuers, countries, key prefixes), context (words of a
gazetteer shortly before it) and contrary context. Expectation-maximisation over the
counts of vote patterns (at most 10 x 3^5 patterns, whatever the corpus holds) estimates how
reliable each labeler is on each kind and how likely each pattern is personal data, with the base spans as sure cases; a logistic span classifier is
fitted to those beliefs, and a proposed span is reported if it gives it more than one half.

Positions come from splitting and extracting with the same pattern: pieces and matches alternate, so their
lengths add up to code-point offsets. Patterns use possessive repeats and refuse to start inside a run
(unless a match has just ended there), so long runs cost linear time.

Defined results: null text counts as empty and has no spans; repeated rows give repeated results; an empty
table gives no rows; other columns do not matter. A proposed span that meets a base span, or a proposed one whose kind has
its turn before, is not reported.
"""

from __future__ import annotations

import math
from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bind, stash

KINDS = ("email", "ip", "card", "phone")
#: All kinds of spans in order: the base ones, then those that only proposers find.
EVERY = (*KINDS, "account", "secret")
#: Turns in which proposers claim text.
TURNS = ("email", "ip", "card", "account", "phone", "secret")
#: Patterns of the base labelers; possessive forms of the stated ones.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Patterns that propose more spans: (test that a text may hold any, pattern).
WIDER = {
    "email": (r"[\(\[\{\x20]at[\)\]\}\x20]", r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++\x20?(?:\(at\)|\[at\]|\{at\}|at\x20)\x20?[A-Za-z0-9-]++(?:\x20?(?:\(dot\)|\[dot\]|\{dot\}|dot\x20)\x20?[A-Za-z0-9-]++)++"),
    "ip": (r":", r"(?<![0-9A-Za-z:])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![0-9A-Za-z:])"),
    "card": (r"[0-9]{4}[./_][0-9]{4}", r"(?<![0-9./_])[0-9]{4}([./_])[0-9]{4}\1[0-9]{4}\1[0-9]{1,7}(?![0-9./_])"),
    "phone": (r"[0-9]{3}", r"(?<![0-9+.-])(?:\([0-9]{2,5}\)[\x20-]?|00[0-9]{1,3}[\x20-]|[0-9]{3}[.-])[0-9]{3,4}[\x20.-][0-9]{3,4}(?![0-9.-])"),
    "account": (r"[A-Z]{2}[0-9]{2}", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}+(?:\x20?[A-Z0-9]{1,3})?+(?![A-Za-z0-9])"),
    "secret": (r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20}", r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]*+[0-9])(?=[0-9+/_-]*+[A-Za-z])[A-Za-z0-9+/_-]{20,}+={0,2}"),
}
#: Fixed word lists of the context and gazetteer labelers.
CONTEXT = {
    "email": r"(mail|contact|write|kontakt|correo|courriel|escrib|schreib|[ée]cri)",
    "ip": r"(\bip\b|address|host|server|adres|serv)",
    "card": r"(card|visa|master|credit|kart|carte|tarjeta|pay)",
    "phone": r"(phone|tel|call|mobile|fax|ruf|appel|llam|handy|contact)",
    "account": r"(iban|account|bank|konto|compte|cuenta|transfer)",
    "secret": r"(token|secret|passw|passphrase|pwd|api.?key|access.?key|private.?key|credential|auth|bearer|client.?id|session|cookie)",
}
CONTRARY = {kind: r"(version|isbn|order|invoice|page|section|figure|serial|part no|bestell|pedido|facture)\W*$" for kind in EVERY} | {"secret": r"(commit|sha-?[0-9]*|md5|checksum|digest|hash|uuid|etag|revision|href|src|url)\W*$"}
GAZETTEER = {
    "email": r"(com|org|net|edu|gov|info|io|co|me|de|fr|es|uk|eu|us|ca|it|nl|be|ch|at|pl|se|no|dk|fi|pt|ie|mx|ar|br|jp|cn|in|au|nz)$",
    "ip": r"^(0\.|10\.|127\.|169\.254\.|192\.168\.|255\.|fe80:|::)",
    "card": r"^(4|5[1-5]|2[2-7]|3[47]|6)",
    "phone": r"^(\+(1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])|00[1-9]|\()",
    "account": r"^(AD|AE|AT|BE|BG|CH|CY|CZ|DE|DK|EE|ES|FI|FR|GB|GI|GR|HR|HU|IE|IL|IS|IT|LI|LT|LU|LV|MC|MT|NL|NO|PL|PT|RO|SA|SE|SI|SK|SM|TR)",
    "secret": r"^(AKIA|ASIA|AIza|gh[opsu]_|github_pat_|glpat-|sk-|sk_|pk_|rk_|xox[abps]-|eyJ|ya29|SG\.)",
}
BEFORE = 40
ROUNDS = 50
ANCHORS = 10.0
LABELERS = ("shape", "check", "gazetteer", "context", "contrary")
#: Labelers whose reliability is known: a wrong check digit or a contrary word is proof; estimating them would let a rare proof talk itself away.
GIVEN = ("check", "contrary")
#: Where estimation starts, also counted as ten spans: chances of each vote on a span that is not personal data, and on one that is.
BELIEFS = {
    "shape": ({-1: 0.01, 0: 0.79, 1: 0.2}, {-1: 0.01, 0: 0.19, 1: 0.8}),
    "check": ({-1: 0.6, 0: 0.3, 1: 0.1}, {-1: 0.0005, 0: 0.1495, 1: 0.85}),
    "gazetteer": ({-1: 0.4, 0: 0.4, 1: 0.2}, {-1: 0.05, 0: 0.35, 1: 0.6}),
    "context": ({-1: 0.01, 0: 0.94, 1: 0.05}, {-1: 0.01, 0: 0.49, 1: 0.5}),
    "contrary": ({-1: 0.4, 0: 0.59, 1: 0.01}, {-1: 0.0005, 0: 0.9895, 1: 0.01}),
}


SPAN = "struct<s:int,e:int,m:string,before:string>"
#: Matches of one text that are numbered together; a text of n matches costs n x BLOCK + (n / BLOCK)^2 steps, not n^2.
BLOCK = 256
#: For an array of numbers `ls`, the sums before each of them, in blocks.
RUNNING = "aggregate({xs}, named_struct('at', {start}, 'out', cast(array() AS array<int>)), (acc, x) -> named_struct('at', acc.at + x, 'out', concat(acc.out, array(acc.at)))).out"
SUMS_BEFORE = f"""IF(size(ls) = 0, cast(array() AS array<int>), element_at(transform(array(transform(sequence(0, cast((size(ls) - 1) div {BLOCK} AS int)), i -> slice(ls, i * {BLOCK} + 1, {BLOCK}))), blocks ->
    flatten(zip_with(blocks, {RUNNING.format(xs="transform(blocks, b -> aggregate(b, 0, (a, y) -> a + y))", start="0")}, (b, o) -> {RUNNING.format(xs="b", start="o")}))), 1))"""


def located(text: str, pattern: str, test: str = "true") -> Column:
    """Array of struct(s, e, m, before) where a test of the text column holds: code-point start, exclusive end and text of each leftmost
    non-overlapping match, and at most `BEFORE` characters between the last match and it. One SQL expression, as building it from
    columns would cost the driver more than a small table costs the tasks."""
    pairs = f"filter(zip_with(regexp_extract_all({text}, r'{pattern}', 0), split({text}, r'{pattern}', -1), (m, g) -> named_struct('m', m, 'n', length(m), 'k', length(g), 'before', right(g, {BEFORE}))), p -> p.m IS NOT NULL)"
    spans = f"zip_with(ps, element_at(transform(array(transform(ps, p -> p.n + p.k)), ls -> {SUMS_BEFORE}), 1), (p, o) -> named_struct('s', o + p.k, 'e', o + p.k + p.n, 'm', p.m, 'before', p.before))"
    return F.expr(f"IF({test}, element_at(transform(array({pairs}), ps -> {spans}), 1), cast(array() AS array<{SPAN}>))")


def luhn(digits: Column) -> Column:
    def share(c: Column, i: Column) -> Column:
        x = c.cast("int")
        return F.when(i % 2 == 0, x).when(x > 4, 2 * x - 9).otherwise(2 * x)

    return F.aggregate(F.transform(F.split(F.reverse(digits), ""), share), F.lit(0), lambda a, x: a + x) % 10 == 0


def only_digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def passes(kind: str, m: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return F.forall(F.split(m, r"\."), lambda p: bind(F.regexp_replace(p, "^0+", ""), lambda q: (F.length(q) < 3) | ((F.length(q) == 3) & (q <= "255"))))
    d = only_digits(m)
    if kind == "card":
        return F.length(d).between(13, 19) & bind(d, lambda x: F.when(F.length(x) <= 19, luhn(x)).otherwise(False))
    return F.length(d).between(9, 15)


def base_spans(text: str) -> dict[str, Column]:
    """Base spans by kind; `text` is the name of a column without nulls."""
    quick = {"email": f"instr({text}, '@') > 0", "ip": f"instr({text}, '.') > 0", "card": f"{text} rlike '[0-9]'", "phone": f"instr({text}, '+') > 0"}

    def checked(kind: str) -> Column:
        return F.filter(located(text, BASE[kind], quick[kind]), lambda x: passes(kind, x["m"]))

    return {k: checked(k) for k in KINDS}


def account_checks(m: Column) -> Column:
    """Remainder 1 of 97 of an account number with its first four characters last and letters as numbers from 10."""
    bare = F.regexp_replace(m, " ", "")
    turned = F.concat(F.substring(bare, F.lit(5), F.length(bare)), F.substring(bare, 1, 4))

    def step(rest: Column, c: Column) -> Column:
        return F.when(c.rlike("[0-9]"), (rest * 10 + c.cast("int")) % 97).otherwise((rest * 100 + F.ascii(c) - 55) % 97)

    return F.aggregate(F.split(turned, ""), F.lit(0), step) == 1


def votes(kind: str, span: Column, wide: bool) -> Column:
    """Struct of the labelers' votes: 1 personal data, -1 not, 0 nothing to say."""
    m = span["m"]
    before = F.lower(span["before"])
    d = only_digits(m)
    yes = lambda test, other=0: F.when(test, 1).otherwise(other)
    if kind == "secret":
        variety = F.size(F.array_distinct(F.split(m, "")))
        shape = yes((F.length(d) >= 3) & (m.rlike("^[0-9a-f]+$") | (m.rlike("[a-z]") & m.rlike("[A-Z]"))))
        check = F.when(variety >= 10, 1).when(variety <= 5, -1).otherwise(0)
    else:
        shape = yes(~m.contains("::")) if kind == "ip" else F.lit(int(kind == "account"))
        sound = {
            "email": lambda: F.length(m) <= 254, "ip": lambda: ~m.rlike(r"^(0|22[4-9]|2[3-5][0-9])\.") & ~F.lower(m).rlike("^ff"), "account": lambda: account_checks(m),
            "card": lambda: F.length(d).between(13, 19) & luhn(d), "phone": lambda: F.length(d).between(9, 15),
        }
        check = yes(sound[kind](), -1)
    known = (F.lower(m) if kind == "email" else d if kind == "card" else m).rlike(GAZETTEER[kind])
    gazetteer = F.when(known, -1).otherwise(0) if kind == "ip" else yes(known, -1 if kind in ("card", "account") else 0)
    return F.struct(
        (shape if wide else F.lit(0)).alias("shape"), check.alias("check"), gazetteer.alias("gazetteer"),
        yes(before.rlike(CONTEXT[kind])).alias("context"), F.when(before.rlike(CONTRARY[kind]), -1).otherwise(0).alias("contrary"),
    )


def clear_of(spans: Column, others: Column) -> Column:
    return F.filter(spans, lambda x: ~F.exists(others, lambda b: (b["s"] < x["e"]) & (x["s"] < b["e"])))


def candidates(docs: DataFrame, doc_id="doc_id", text="text") -> DataFrame:
    """doc_id, base spans by kind, and all spans with votes; written once, as both training and the answer read them."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("t"))
    wide = [located("t", pattern, f"t rlike r'{test}'").alias(f"w_{k}") for k, (test, pattern) in WIDER.items()]
    rows = rows.select("doc_id", *[v.alias(f"b_{k}") for k, v in base_spans("t").items()], *wide)
    bare = lambda xs: F.transform(xs, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e")))
    every, taken = [], [F.col(f"b_{k}") for k in KINDS]
    for k in TURNS:
        i = EVERY.index(k)
        tag = lambda xs, wide, i=i, k=k: F.transform(xs, lambda x: F.struct(F.lit(i).alias("kind"), x["s"].alias("s"), x["e"].alias("e"), F.lit(wide).alias("wide"), votes(k, x, wide).alias("v")))
        clear = clear_of(F.col(f"w_{k}"), F.flatten(F.array(*[bare(c) for c in taken])))
        every += [tag(F.col(f"b_{k}"), False)] if k in KINDS else []
        every.append(tag(clear, True))
        taken.append(F.col(f"w_{k}"))
    return rows.select("doc_id", *[bare(F.col(f"b_{k}")).alias(f"b_{k}") for k in KINDS], F.flatten(F.array(*every)).alias("spans"))


def estimate(patterns: list[tuple[int, bool, tuple[int, ...], int]]) -> tuple[list[float], list, list[float]]:
    """EM over (kind, proposed, votes, count): by kind the prior and each labeler's P(vote | truth), and the belief of each pattern.

    Base spans are personal data by definition: their belief stays at one, and those of a kind together weigh as `ANCHORS` spans at most."""
    prior = [0.5] * len(EVERY)
    table = [[[dict(BELIEFS[name][y]) for y in (0, 1)] for name in LABELERS] for _ in EVERY]
    belief = [1.0 if not proposed else 0.5 for _, proposed, *_ in patterns]
    sure = [sum(c for k, proposed, _, c in patterns if k == kind and not proposed) for kind in range(len(EVERY))]
    mass = [c if proposed else c * min(1.0, ANCHORS / sure[kind]) for kind, proposed, _, c in patterns]
    for _ in range(ROUNDS):
        for n, (kind, proposed, vs, _c) in enumerate(patterns):
            if proposed:
                yes, no = math.log(prior[kind]), math.log(1 - prior[kind])
                for j, v in enumerate(vs):
                    yes += math.log(table[kind][j][1][v])
                    no += math.log(table[kind][j][0][v])
                belief[n] = 1 / (1 + math.exp(min(50.0, max(-50.0, no - yes))))
        for kind in range(len(EVERY)):
            own = [(b, m, vs) for b, m, (k, _, vs, _c) in zip(belief, mass, patterns, strict=True) if k == kind]
            prior[kind] = (5 + sum(b * m for b, m, _ in own)) / (10 + sum(m for _, m, _ in own))
            for j, name in enumerate(LABELERS):
                for y in (0, 1) if name not in GIVEN else ():
                    got = {v: 10 * x for v, x in BELIEFS[name][y].items()}
                    for b, m, vs in own:
                        got[vs[j]] += m * (b if y else 1 - b)
                    total = sum(got.values())
                    table[kind][j][y] = {v: x / total for v, x in got.items()}
    return prior, table, belief


def fit_classifier(patterns, belief, rounds=800, rate=0.5) -> tuple[list[float], list[list[float]]]:
    """Logistic regression of the beliefs on the votes, each pattern once: an offset for each kind, for each labeler a weight of a no and of a yes."""
    offset, weight = [0.0] * len(EVERY), [[0.0, 0.0] for _ in LABELERS]
    on = [(kind, [(j, int(v > 0)) for j, v in enumerate(vs) if v], b) for (kind, _, vs, _), b in zip(patterns, belief, strict=True)]
    share = {kind: sum(k == kind for k, *_ in on) for kind in range(len(EVERY))}
    uses = Counter(x for _, votes_, _ in on for x in votes_)
    for _ in range(rounds):
        go, gw = [0.0] * len(EVERY), [[0.0, 0.0] for _ in LABELERS]
        for kind, votes_, b in on:
            z = offset[kind] + sum(weight[j][v] for j, v in votes_)
            slope = b - 1 / (1 + math.exp(-max(-50.0, min(50.0, z))))
            go[kind] += slope
            for j, v in votes_:
                gw[j][v] += slope
        offset = [o + rate * g / max(share[k], 1) for k, (o, g) in enumerate(zip(offset, go, strict=True))]
        weight = [[w + rate * g / max(uses[j, v], 1) for v, (w, g) in enumerate(zip(ws, gs, strict=True))] for j, (ws, gs) in enumerate(zip(weight, gw, strict=True))]
    return offset, weight


def evidence(offset: list[float], weight: list[list[float]], kind: int, vs) -> float:
    return offset[kind] + sum(weight[j][int(v > 0)] for j, v in enumerate(vs) if v)


def spans_text(spans: Column) -> Column:
    """Comma-joined kind:start:end of structs (kind, s, e), by kind as listed, then start."""
    names = F.array(*[F.lit(k) for k in EVERY])
    return F.array_join(F.transform(F.sort_array(spans), lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["s"], x["e"])), ",")


def detect(docs: DataFrame, doc_id="doc_id", text="text") -> DataFrame:
    """Per document: doc_id, base spans b_<kind> and `spans`, the reported structs (kind, s, e)."""
    found = stash(candidates(docs, doc_id, text), "pii")
    counted = found.select(F.explode("spans").alias("x")).groupBy("x.kind", "x.wide", *[F.col(f"x.v.{n}").alias(n) for n in LABELERS]).count()
    patterns = sorted((r[0], r[1], tuple(r[2 : 2 + len(LABELERS)]), r[-1]) for r in counted.collect())  # at most 10 * 3^5 rows
    _, _, belief = estimate(patterns)
    offset, weight = fit_classifier(patterns, belief)
    offsets = F.array(*[F.lit(x) for x in offset])

    def believed(x: Column) -> Column:
        z = F.get(offsets, x["kind"])
        for n, (no, yes) in zip(LABELERS, weight, strict=True):
            z = z + F.when(x["v"][n] > 0, F.lit(yes)).when(x["v"][n] < 0, F.lit(no)).otherwise(F.lit(0.0))
        return ~x["wide"] | (z > 0)

    reported = F.transform(F.filter(F.col("spans"), believed), lambda x: F.struct(x["kind"].alias("kind"), x["s"].alias("s"), x["e"].alias("e")))
    return found.select("doc_id", *[f"b_{k}" for k in KINDS], reported.alias("spans"))


def digest(docs: DataFrame) -> DataFrame:
    """doc_id, counts and hash of the base spans, all spans as text, then counts of the proposed spans by kind and of all spans."""
    spans = detect(docs)
    numbered = lambda i, k: F.transform(F.col(f"b_{k}"), lambda x: F.struct(F.lit(i).alias("kind"), x["s"].alias("s"), x["e"].alias("e")))
    base = F.flatten(F.array(*[numbered(i, k) for i, k in enumerate(KINDS)]))
    of_kind = lambda i: F.size(F.filter("spans", lambda x: x["kind"] == i)).cast("long")
    return spans.select(
        "doc_id", *[F.size(f"b_{k}").cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(spans_text(base), 256).alias("base_sha256"), spans_text(F.col("spans")).alias("spans"),
        *[of_kind(i).alias(f"n_{k}") for i, k in enumerate(EVERY) if k not in KINDS], F.size("spans").cast("long").alias("n_spans"),
    )
