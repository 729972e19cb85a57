"""Quality rules with host-level verdicts.

Row rules run inside the scan: base rules, which reject a document by themselves,
and soft ones (share of symbols, repeated lines, mean length of words), which only
count against its host. Documents that fail any rule are summed by host; each
host's rate is shrunk towards a beta prior fitted to all hosts by moments weighted
with their sizes. The prior also sets the limits: a host whose rate lies far above
its mean is suspect, and its documents have to pass the soft rules too; half-way
from there to one it is condemned with all its documents. Hosts that differ by
chance alone are neither.

Nulls: a null text is empty, a null source is the host ''. A repeated row counts
as often as it stands there. Ties: a rate equal to a limit has reached it. An empty
text has no words and fails; an empty table gives an empty result. Very long texts
are measured whole. Filtering gives back whole rows, whatever other columns are
called.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, cut, join_checked, let, packed, text_of, words_of

SYMBOLS = "#*$%&|<>"
#: Whole lines that hold a word; possessive, so that white lines cost no backtracking.
WORDED_LINE = r"(?md)^[\x20\x09\x0B-\x0D]*+[^\x20\x09-\x0D][^\n]*"


@dataclass(frozen=True)
class QualityParams:
    least_words: int = 50
    repeat_percent: int = 50
    symbol_percent: int = 10  # soft: more symbols than so many a hundred words
    dup_lines: int = 3  # soft: so many repeated lines
    word_length: tuple[int, int] = (3, 10)  # soft: mean code points of a word outside this
    deviations: float = 2.0  # of the prior, above its mean, from which a host is suspect
    least_share: float = 0.25  # of the way from the mean to one that this is at least ...
    most_share: float = 0.5  # ... and at most
    least_weight: float = 2.0  # bounds of the prior's weight in documents
    most_weight: float = 1000.0


def _repeat_words(words: Column, window: int = 3) -> Column:
    """Words inside any ``window`` that stands twice or more in the text.

    Windows are sorted by a 32-bit hash with their position packed below it;
    windows that share a hash with a neighbour are compared as text, so hash
    collisions never count.
    """
    def packed(w, i):
        h = F.hash(*[F.get(w, i + k) for k in range(window)]).cast("long").bitwiseAND(F.lit(0xFFFFFFFF))
        return F.shiftleft(h, 31).bitwiseOR(i.cast("long"))

    def beside(a, i, key):
        return F.coalesce(key(F.get(a, i - 1)) == key(F.get(a, i)), F.lit(False)) | F.coalesce(key(F.get(a, i + 1)) == key(F.get(a, i)), F.lit(False))

    def covered(w):
        sorted_keys = F.array_sort(F.transform(F.sequence(F.lit(0), F.size(w) - window), lambda i: packed(w, i)))
        maybe = let(sorted_keys, lambda s: F.filter(s, lambda x, i: beside(s, i, lambda v: F.shiftright(v, 31))))
        named = let(maybe, lambda m: F.array_sort(F.transform(m, lambda x: let(
            x.bitwiseAND(F.lit(0x7FFFFFFF)).cast("int"),
            lambda p: F.struct(F.concat_ws(" ", F.slice(w, p + 1, window)).alias("gram"), p.alias("at"))))))
        places = let(named, lambda n: F.array_sort(F.transform(
            F.filter(n, lambda x, i: beside(n, i, lambda v: v["gram"])), lambda x: x["at"])))
        return let(places, lambda p: F.aggregate(
            F.transform(p, lambda x, i: F.least(F.lit(window), F.coalesce(F.get(p, i + 1) - x, F.lit(window)))),
            F.lit(0), lambda total, x: total + x))

    return F.when(F.size(words) >= window, let(words, covered)).otherwise(F.lit(0)).cast("long")


def score_documents(docs: DataFrame, params: QualityParams = QualityParams(), text: str = "text") -> DataFrame:
    """``docs`` with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, soft_failed. Narrow."""
    body = text_of(text)
    lines = F.regexp_extract_all(body, F.lit(WORDED_LINE), F.lit(0))
    out = docs.withColumn("_words", words_of(body)).withColumns({
        "n_words": F.size("_words").cast("long"),
        "word_chars": F.char_length(F.translate(body, SPACES, "")).cast("long"),
        "n_symbols": (F.char_length(body) - F.char_length(F.translate(body, SYMBOLS, ""))).cast("long"),
        "n_dup_lines": let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
        "n_repeat_words": _repeat_words(F.col("_words")),
    }).drop("_words")
    failed = (F.col("n_words") < params.least_words) | (F.lit(100) * F.col("n_repeat_words") > F.lit(params.repeat_percent) * F.col("n_words"))
    low, high = params.word_length
    soft = (F.lit(100) * F.col("n_symbols") > F.lit(params.symbol_percent) * F.col("n_words")) | (F.col("n_dup_lines") >= params.dup_lines) | (
        F.col("word_chars") < low * F.col("n_words")) | (F.col("word_chars") > high * F.col("n_words"))
    return out.withColumns({"base_failed": failed, "soft_failed": soft})


@dataclass(frozen=True)
class HostPrior:
    """Beta prior of the hosts' failure rates, and the rates from which a host is suspect and condemned."""

    mean: float
    weight: float
    suspect: float
    condemned: float


def host_prior(hosts: DataFrame, params: QualityParams = QualityParams()) -> HostPrior:
    """From (n_docs, n_failed) a host. The spread between hosts is what is left of theirs once chance within hosts is taken out."""
    n, x = F.col("n_docs").cast("double"), F.col("n_failed").cast("double")
    k, total, failed, squares, q = (float(v or 0) for v in hosts.agg(F.count(F.lit(1)), F.sum(n), F.sum(x), F.sum(n * n), F.sum(x * x / n)).first())
    mean = failed / total if total else 0.0
    chance = mean * (1 - mean)
    room = total - squares / total - (k - 1) if total else 0.0
    rho = ((q - failed * mean) / chance - (k - 1)) / room if chance > 0 and room > 0 else 0.0
    weight = min(params.most_weight, max(params.least_weight, 1 / rho - 1)) if rho > 0 else params.most_weight
    step = params.deviations * (chance / (weight + 1)) ** 0.5
    suspect = mean + min(max(step, params.least_share * (1 - mean)), params.most_share * (1 - mean))
    return HostPrior(mean, weight, round(suspect, 9), round((1 + suspect) / 2, 9))


def host_verdicts(scored: DataFrame, params: QualityParams = QualityParams(), host: str = "source") -> DataFrame:
    """One row a host: _host, n_docs, n_failed, rate (shrunk), suspect, condemned."""
    hosts = scored.groupBy(F.coalesce(F.col(host).cast("string"), F.lit("")).alias("_host")).agg(
        F.count(F.lit(1)).alias("n_docs"), F.sum((F.col("base_failed") | F.col("soft_failed")).cast("long")).alias("n_failed"))
    hosts = cut(hosts)
    prior = host_prior(hosts, params)
    rate = F.round((F.col("n_failed") + F.lit(prior.mean * prior.weight)) / (F.col("n_docs") + F.lit(prior.weight)), 9)
    return hosts.withColumn("rate", rate).withColumns({"suspect": F.col("rate") >= prior.suspect, "condemned": F.col("rate") >= prior.condemned})


def judge(scored: DataFrame, params: QualityParams = QualityParams(), host: str = "source") -> DataFrame:
    """``scored`` with ``kept``: the row rules hold, and its host's verdict lets it pass. ``scored`` is read twice."""
    bad = host_verdicts(scored, params, host).where("suspect").select("_host", F.col("condemned").alias("_all"))
    if bad.isEmpty():
        return scored.withColumn("kept", ~F.col("base_failed"))
    keyed = scored.withColumn("_host", F.coalesce(F.col(host).cast("string"), F.lit("")))
    passes = F.col("_all").isNull() | ~F.col("_all") & ~F.col("soft_failed")
    return join_checked(keyed, bad, "_host").withColumn("kept", ~F.col("base_failed") & passes).drop("_host", "_all")


def quality_table(docs: DataFrame, params: QualityParams = QualityParams()) -> DataFrame:
    """Measures and verdict of every document, without texts."""
    measured = score_documents(docs, params).select(
        "doc_id", "source", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "soft_failed")
    return judge(cut(measured), params).drop("source")


def clean_documents(docs: DataFrame, params: QualityParams = QualityParams()) -> DataFrame:
    """The rows of ``docs`` that rules and hosts' verdicts let pass, with their own columns.

    The rules run twice, once for the hosts' sums and once for the rows: that takes CPU, while a table of
    measured rows would hold all texts on shared disk until the result is read.
    """
    rows, whole = packed(docs, "text", "source")
    return judge(score_documents(rows, params), params).where("kept").select(f"{whole}.*")
