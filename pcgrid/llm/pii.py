"""Personal data: generators propose spans, boosted trees choose among them.

Base kinds (email, ip, card, phone) are matched and validated by fixed rules.
High-recall generators propose further, overlapping spans: long tokens that may
be secrets, digit groups that may be local phone numbers or identity numbers, and
masked addresses. Boosted trees over format and context features score each
candidate; a threshold calibrated on held-out examples decides. The trees are
fitted on the driver to examples made by rule, and run as SQL expressions.

Spans are found without Python: a pattern's matches and the gaps between them
come from the same matcher, and running sums of their lengths give the places.

Redaction cuts the spans that were found on the original text, all kinds at once:
overlapping spans go as one, under the kind of the first of them (the longest of
those that start together).

Nulls: a null text is empty and has no spans; redaction leaves it null. Repeated
rows are scanned each; empty tables give empty results; other columns pass through
redaction unchanged. Ties: spans that start together are listed in the order of
KINDS. Very long texts are scanned whole, in time linear in their length.
"""

from __future__ import annotations

import random
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, text_of

# The base kinds in their order, as patterns. Possessive repeats and
# start conditions change nothing in what matches; they keep long runs linear.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# What a text must hold for the kind to be possible at all.
HINT = {"email": "@", "ip": ".", "card": "", "phone": "+"}
IP_PART = r"(?:0++|0*+(?:[1-9][0-9]?|1[0-9]{2}|2[0-4][0-9]|25[0-5]))"  # at most 255, leading zeros allowed

_TOKEN = r"[A-Za-z0-9_/+=-]"
GENERATORS = {
    "secret": rf"(?<!{_TOKEN})(?={_TOKEN}*?[0-9]){_TOKEN}{{16,}}+",
    "local_phone": r"(?<![0-9+])(?<![0-9][ .-])\(?[0-9]{2,4}\)?[ .-][0-9]{2,4}[ .-][0-9]{2,4}(?![0-9])(?![ .-][0-9])",
    "masked_email": r"(?i)(?<![a-z0-9._-])[a-z0-9._-]++ ?[\[(]at[\])] ?[a-z0-9-]++(?: ?[\[(]dot[\])] ?[a-z0-9-]++)++",
}
KINDS = [*BASE, *GENERATORS]
CHUNK = 512
PIECE = 1_024  # code points that redaction rebuilds together
BEFORE = 24

# Words in front of a span that speak for it.
SECRET_WORDS = r"(?i)(token|secret|passw|pwd|api[_ -]?key|key|auth|bearer)"
PHONE_WORDS = r"(?i)(phone|tel|call|mobile|cell|fax|contact|ssn|social)"
FEATURES = ["is_secret", "is_phone", "is_masked", "length", "digits", "letters", "upper", "lower", "classes", "hex", "separators", "hyphens", "changes", "secret_word", "phone_word", "quoted", "assigned"]


def running_starts(lengths: Column) -> Column:
    """Sum of the lengths before each place; in chunks, so that the cost is not the square of the number of matches."""
    def scan(a: Column, start: Column) -> Column:
        zero = F.struct(start.cast("long").alias("sum"), F.array().cast("array<bigint>").alias("out"))
        return F.aggregate(a, zero, lambda s, x: F.struct((s["sum"] + x).alias("sum"), F.concat(s["out"], F.array(s["sum"])).alias("out")))["out"]

    def chunked(a: Column) -> Column:
        parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(a) - 1) / CHUNK).cast("int")), lambda j: F.slice(a, j * CHUNK + 1, F.lit(CHUNK)))
        return let(parts, lambda p: F.flatten(F.zip_with(
            p, scan(F.transform(p, lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda s, x: s + x)), F.lit(0)), scan)))

    return F.when(F.size(lengths) > 0, let(lengths, chunked)).otherwise(F.array().cast("array<bigint>"))


def all_matches(text: Column, pattern: str) -> Column:
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def located(text: Column, pattern: str, matches: Column) -> Column:
    """array<struct<start,end,m,before,after>> of the pattern's matches (``matches``: what all_matches gives)."""
    def place(gaps: Column) -> Column:
        lengths = F.transform(matches, lambda m, i: (F.char_length(F.get(gaps, i)) + F.char_length(m)).cast("long"))
        return let(running_starts(lengths), lambda starts: F.transform(matches, lambda m, i: let(
            F.get(starts, i) + F.char_length(F.get(gaps, i)), lambda at: F.struct(
                at.alias("start"), (at + F.char_length(m)).alias("end"), m.alias("m"),
                F.right(F.get(gaps, i), F.lit(BEFORE)).alias("before"), F.left(F.get(gaps, i + 1), F.lit(1)).alias("after")))))

    return let(F.split(text, pattern, -1), place)


def digits_of(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    def term(d: Column, i: Column) -> Column:
        twice = d.cast("int") * (1 + i % 2)
        return F.when(twice > 9, twice - 9).otherwise(twice)

    return F.aggregate(F.transform(F.regexp_extract_all(F.reverse(digits), F.lit("[0-9]"), F.lit(0)), term), F.lit(0), lambda s, x: s + x) % 10 == 0


def valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        return m.rlike(rf"^{IP_PART}(?:\.{IP_PART}){{3}}$")
    if kind == "card":
        return F.when(F.char_length(m) < 14, F.lit(False)).otherwise(let(digits_of(m), lambda d: F.when(F.char_length(d).between(14, 19), luhn(d)).otherwise(F.lit(False))))
    if kind == "phone":
        return F.char_length(digits_of(m)).between(10, 15)
    return F.lit(True)


_SPAN = "array<struct<start:bigint,rank:int,kind:string,end:bigint>>"


def _span(kind: str, s: Column) -> Column:
    return F.struct(s["start"].alias("start"), F.lit(KINDS.index(kind)).alias("rank"), F.lit(kind).alias("kind"), s["end"].alias("end"))


def base_spans(text: Column, kind: str) -> Column:
    pattern = BASE[kind]

    def keep(matches: Column) -> Column:
        return F.when(F.exists(matches, lambda m: valid(kind, m)), F.transform(
            F.filter(located(text, pattern, matches), lambda s: valid(kind, s["m"])), lambda s: _span(kind, s)))

    found = let(all_matches(text, pattern), keep)
    found = F.when(F.contains(text, F.lit(HINT[kind])), found) if HINT[kind] else found
    return F.coalesce(found, F.array().cast(_SPAN))


def features(kind: str, s: Column) -> Column:
    """The candidate's FEATURES as an array of doubles."""
    m = s["m"]
    n = lambda pattern: F.regexp_count(m, F.lit(pattern))
    flag = lambda c: F.when(c, F.lit(1)).otherwise(F.lit(0))
    values = [
        F.lit(int(kind == "secret")), F.lit(int(kind == "local_phone")), F.lit(int(kind == "masked_email")),
        F.char_length(m), n("[0-9]"), n("[A-Za-z]"), n("[A-Z]"), n("[a-z]"),
        flag(n("[0-9]") > 0) + flag(n("[A-Z]") > 0) + flag(n("[a-z]") > 0),
        flag(m.rlike("^[0-9a-fA-F]+$")), n(r"[^A-Za-z0-9]"), n("-"), n("[A-Za-z][0-9]|[0-9][A-Za-z]"),
        flag(s["before"].rlike(SECRET_WORDS)), flag(s["before"].rlike(PHONE_WORDS)),
        flag(s["after"].rlike("[\"'`]")), flag(s["before"].rlike("[=:] ?[\"'`]?$")),
    ]
    return F.array(*[v.cast("double") for v in values])


# ---- boosted trees: examples by rule, fitting, and the SQL form ----------------

@dataclass(frozen=True)
class Tree:
    feature: int
    cut: float
    left: tuple[int, float, float, float]  # feature, cut, value at most, value above
    right: tuple[int, float, float, float]


@dataclass(frozen=True)
class Model:
    bias: float
    trees: tuple[Tree, ...]
    threshold: float


def examples(seed: int, n: int = 1500) -> tuple[list[tuple[str, str, str, str]], np.ndarray]:
    """(kind, span, before, after) and 0/1, made by rule: secrets and numbers against names, dates, ranges and identifiers."""
    r = random.Random(seed)
    pick = lambda alphabet, k: "".join(r.choice(alphabet) for _ in range(k))
    low, up, num = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    word = lambda: pick(low, r.randint(3, 9))
    rows, y = [], []

    def put(kind, span, before, after, label):
        rows.append((kind, span, before[-BEFORE:], after[:1]))
        y.append(label)

    named = ["token = \"", "api_key: ", "secret=", "password: '", "Authorization: Bearer ", "key = "]
    phone = ["call me at ", "phone: ", "tel ", "mobile ", "my fax is ", "contact "]
    for _ in range(n):
        plain = " ".join(word() for _ in range(4)) + " "
        put("secret", pick("0123456789abcdef", r.choice([32, 40, 64])), r.choice(named + [plain]), r.choice("\"' ,."), 1)
        put("secret", pick(low + up + num, r.randint(20, 60)), r.choice(named), r.choice("\"' "), 1)
        put("secret", r.choice(["AKIA", "ghp_", "sk_live_", "xoxb-"]) + pick(low + up + num, r.randint(16, 36)), r.choice(named + [plain]), " ", 1)
        put("secret", "-".join([word() for _ in range(r.randint(3, 5))] + [pick(num, r.randint(1, 4))]), plain, r.choice(" .,"), 0)
        put("secret", word() + word() + word() + pick(num, r.randint(1, 3)), plain, r.choice(" .,"), 0)
        put("secret", f"{r.randint(1990, 2030)}-{r.randint(10, 12)}-{r.randint(10, 28)}-" + word() + "-" + word(), plain, " ", 0)
        put("secret", "/".join(word() for _ in range(4)) + "/" + pick(num, 3), plain, " ", 0)
        put("secret", pick(num, r.randint(16, 22)), plain, " ", 0)
        put("local_phone", f"({pick(num, 3)}) {pick(num, 3)}-{pick(num, 4)}", r.choice(phone + [plain]), r.choice(" .,"), 1)
        put("local_phone", f"{pick(num, 3)}{(c := r.choice('-. '))}{pick(num, 3)}{c}{pick(num, 4)}", r.choice(phone), r.choice(" .,"), 1)
        put("local_phone", f"{r.randint(1990, 2030)}-{r.randint(10, 12)}-{r.randint(10, 28)}", plain, r.choice(" .,"), 0)
        put("local_phone", f"{pick(num, 2)}.{pick(num, 2)}.{r.randint(1990, 2030)}", plain, " ", 0)
        put("local_phone", f"{pick(num, 3)} {pick(num, 2)} {pick(num, 2)}", plain, " ", 0)
        put("masked_email", f"{word()} [at] {word()} [dot] com", plain, " ", 1)
    return rows, np.array(y, float)


def feature_matrix(rows: list[tuple[str, str, str, str]]) -> np.ndarray:
    """The FEATURES in Python, for fitting and tests; :func:`features` is the same in SQL."""
    import re

    def one(kind: str, m: str, before: str, after: str) -> list[float]:
        n = lambda p: len(re.findall(p, m))
        return [kind == "secret", kind == "local_phone", kind == "masked_email", len(m), n("[0-9]"), n("[A-Za-z]"), n("[A-Z]"), n("[a-z]"),
                (n("[0-9]") > 0) + (n("[A-Z]") > 0) + (n("[a-z]") > 0), bool(re.search("^[0-9a-fA-F]+$", m)), n("[^A-Za-z0-9]"), n("-"), n("[A-Za-z][0-9]|[0-9][A-Za-z]"),
                bool(re.search(SECRET_WORDS, before)), bool(re.search(PHONE_WORDS, before)), bool(re.search("[\"'`]", after)), bool(re.search("[=:] ?[\"'`]?$", before))]

    return np.array([one(*r) for r in rows], float)


def raw_scores(model: Model, x: np.ndarray) -> np.ndarray:
    out = np.full(len(x), model.bias)
    for t in model.trees:
        a, b = t.left, t.right
        out += np.where(x[:, t.feature] <= t.cut, np.where(x[:, a[0]] <= a[1], a[2], a[3]), np.where(x[:, b[0]] <= b[1], b[2], b[3]))
    return out


def _stump(x: np.ndarray, g: np.ndarray, h: np.ndarray, cuts: list[np.ndarray]) -> tuple[float, int, float]:
    """(gain, feature, cut) of the best split by the second-order gain."""
    best, total = (0.0, 0, float("inf")), (g.sum(), h.sum())
    score = lambda a, b: a * a / (b + 1.0)
    for f, own in enumerate(cuts):
        for c in own:
            on = x[:, f] <= c
            gl, hl = g[on].sum(), h[on].sum()
            gain = score(gl, hl) + score(total[0] - gl, total[1] - hl) - score(*total)
            if gain > best[0] + 1e-9:
                best = (float(gain), f, float(c))
    return best


@lru_cache(maxsize=4)
def fitted(n_trees: int = 24, rate: float = 0.4, precision: float = 0.995) -> Model:
    """Boosted two-level trees; the threshold is the lowest with the wanted precision on examples the trees have not seen."""
    rows, y = examples(1, 300)
    x = feature_matrix(rows)
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, 17)[:-1])) for f in range(x.shape[1])]
    bias, trees = float(np.log(y.mean() / (1 - y.mean()))), []
    raw = np.full(len(y), bias)
    for _ in range(n_trees):
        p = 1 / (1 + np.exp(-raw))
        g, h = y - p, p * (1 - p)
        _, f, c = _stump(x, g, h, cuts)
        sides = []
        for on in (x[:, f] <= c, x[:, f] > c):
            _, f2, c2 = _stump(x[on], g[on], h[on], cuts)
            leaf = lambda part: round(float(rate * g[part].sum() / (h[part].sum() + 1.0)), 6)  # noqa: B023, E731
            sides.append((f2, c2, leaf(on & (x[:, f2] <= c2)), leaf(on & (x[:, f2] > c2))))
        trees.append(Tree(f, c, *sides))
        raw = raw_scores(Model(bias, tuple(trees), 0.0), x)
    model = Model(round(bias, 6), tuple(trees), 0.0)
    rows, y = examples(2, 300)
    s = raw_scores(model, feature_matrix(rows))
    order = np.argsort(-s, kind="stable")
    kept = np.cumsum(y[order]) / np.arange(1, len(y) + 1)
    good = np.nonzero(kept >= precision)[0]
    threshold = float(s[order][good[-1]]) if len(good) else float(s.max())
    return Model(model.bias, model.trees, max(0.0, round(threshold - 1e-6, 6)))


def score_column(model: Model, x: Column) -> Column:
    """The trees as nested CASE expressions over an array of features."""
    at = lambda f: F.get(x, F.lit(f))
    side = lambda s: F.when(at(s[0]) <= F.lit(float(s[1])), F.lit(s[2])).otherwise(F.lit(s[3]))
    out = F.lit(model.bias)
    for t in model.trees:
        out = out + F.when(at(t.feature) <= F.lit(float(t.cut)), side(t.left)).otherwise(side(t.right))
    return out


def chosen_spans(text: Column, kind: str, model: Model) -> Column:
    """The generator's candidates that the trees choose."""
    def keep(matches: Column) -> Column:
        picked = lambda s: let(features(kind, s), lambda x: score_column(model, x)) >= model.threshold
        return F.when(F.size(matches) > 0, F.transform(F.filter(located(text, GENERATORS[kind], matches), picked), lambda s: _span(kind, s)))

    return F.coalesce(F.when(_possible(text, kind), let(all_matches(text, GENERATORS[kind]), keep)), F.array().cast(_SPAN))


def _possible(text: Column, kind: str) -> Column:
    """A cheap test that loses nothing."""
    return F.lower(text).contains("at") if kind == "masked_email" else text.rlike("[0-9]")


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def find_spans(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with one array of spans for each kind, named _<kind>. Narrow."""
    body, model = text_of(text), fitted()
    out = docs.withColumns({f"_{k}": base_spans(body, k) for k in BASE})
    return out.withColumns({f"_{k}": chosen_spans(body, k, model) for k in GENERATORS})


def pii_table(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans."""
    found = find_spans(docs.select("doc_id", "text"))
    base, every = F.concat(*[F.col(f"_{k}") for k in BASE]), F.concat(*[F.col(f"_{k}") for k in KINDS])
    return found.select("doc_id", *[F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in BASE], F.sha2(_joined(base), 256).alias("base_sha256"), _joined(every).alias("spans"))


def redact(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the chosen spans of each text replaced by their kind in brackets."""
    return docs.withColumn(text, _redacted(F.col(text), fitted()))


def _redacted(body: Column, model: Model) -> Column:
    spans = F.concat(*[base_spans(body, k) for k in BASE], *[chosen_spans(body, k, model) for k in GENERATORS])
    return F.when(body.isNotNull(), let(spans, lambda s: F.when(F.size(s) > 0, _without(body, s)).otherwise(body)))


def _without(body: Column, spans: Column) -> Column:
    """The text without the spans, piece by piece: a piece looks at the spans that meet it and at no others' text."""
    ordered = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("minus_end"), s["rank"].alias("rank"), F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]")).alias("label"))))

    def kept(piece: Column, first: Column, met: Column) -> Column:
        past = lambda n: F.greatest(first, -F.coalesce(F.array_min(F.transform(F.slice(met, F.lit(1), n), lambda s: s["minus_end"])), F.lit(0).cast("long")))
        between = lambda a, n: F.substring(piece, (a - first + 1).cast("int"), F.greatest(n, F.lit(0)).cast("int"))
        parts = F.transform(met, lambda s, i: let(past(i), lambda a: F.concat(
            between(a, s["start"] - a), F.when((s["start"] >= a) & (s["start"] >= first), s["label"]).otherwise(F.lit("")))))
        tail = let(past(F.size(met)), lambda a: between(a, F.char_length(piece) - (a - first)))
        return F.concat(F.array_join(parts, ""), tail)

    def cut_all(s: Column) -> Column:
        pieces = F.regexp_extract_all(body, F.lit(rf"(?s).{{1,{PIECE}}}"), F.lit(0))

        def one(piece: Column, i: Column) -> Column:
            first = (i * PIECE).cast("long")
            met = F.filter(s, lambda x: (x["start"] < first + PIECE) & (-x["minus_end"] > first))
            return let(met, lambda m: F.when(F.size(m) > 0, kept(piece, first, m)).otherwise(piece))

        return F.array_join(F.transform(pieces, one), "")

    return let(ordered, cut_all)
