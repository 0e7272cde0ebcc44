"""Quality rules with host-level verdicts, in DataFrame functions alone.

Each text is measured by a few rules. The failures are summed by host (here the column `source`), every host's rate
of failures is shrunk towards the corpus by a beta prior that is fitted to the hosts' rates by their moments, and the
verdicts go back to the documents. A host's documents are rejected if it fails some rule, by its posterior and as good as
certainly (`SURE` standard deviations below its mean), more than `FACTOR` times as often as the corpus. The limit is
never under `LEAST`, as whoever fails seldom is no junk host though all others fail still less, and never over `MOST`,
as junk hosts may make up most of the corpus.

Defined results: null and empty texts have no words and fail; a null host is a host of its own; repeated rows count
and are returned once each; texts of any length are measured whole; of equal rates the hosts share the verdict; an empty
table gives an empty result. Columns of the input whose name a measure uses are replaced in the result of measure() and
leave the others untouched.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relrank.llm.common import staged, words_col

SYMBOLS = "#*$%&|<>"
#: Names of the rules: a column `fails_<name>` each. A host answers for all of them, a document for the first two.
RULES = ("short", "repeats", "symbols", "dup_lines", "word_length")
#: Hosts up to this number may be broadcast as a list of names.
BROADCAST_HOSTS = 100_000
#: When a host goes: see above.
FACTOR, LEAST, MOST, SURE = 3.0, 0.2, 0.5, 2.0


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """`body` of a value that is computed once."""
    return F.get(F.transform(F.array(value), body), 0)


def _repeat_words(words: Column) -> Column:
    """How many words stand in a five-word window that the text has twice or more."""

    def of_hashes(h: Column) -> Column:
        windows = F.transform(F.sequence(F.lit(0), F.size(h) - 5), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(5)]))
        return _let(windows, of_windows)

    def of_windows(win: Column) -> Column:
        placed = F.array_sort(F.transform(win, lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(win)) == F.size(win), F.lit(0)).otherwise(_let(placed, of_placed))

    def of_placed(s: Column) -> Column:
        same = lambda a, j: F.coalesce(F.get(s, j)["x"] == a["x"], F.lit(False))
        twice = F.filter(s, lambda a, j: same(a, j - 1) | same(a, j + 1))
        starts = F.array_sort(F.transform(twice, lambda a: a["i"]))
        begin = F.struct(F.lit(-5).alias("last"), F.lit(0).alias("covered"))
        step = lambda acc, p: F.struct(p.alias("last"), (acc["covered"] + F.least(F.lit(5), p - acc["last"])).alias("covered"))
        return F.aggregate(starts, begin, step, lambda acc: acc["covered"])

    return F.when(F.size(words) < 5, F.lit(0)).otherwise(_let(F.transform(words, lambda w: F.xxhash64(w)), of_hashes))


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, fails_<rule> for each rule, and base_failed."""
    whole = F.coalesce(F.col(text), F.lit(""))
    with_word = F.filter(F.split(whole, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))
    counts = _let(words_col(F.col(text)), lambda w: F.struct(F.size(w).cast("long").alias("n"), _repeat_words(w).cast("long").alias("r")))
    lines = _let(with_word, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("d")))
    bare = lambda chars: F.char_length(F.translate(whole, chars, "")).cast("long")
    out = docs.withColumns({"_counts": counts, "_lines": lines, "word_chars": bare(" \t\n\x0b\f\r"), "n_symbols": F.char_length(whole).cast("long") - bare(SYMBOLS)})
    out = out.withColumns({"n_words": F.col("_counts.n"), "n_repeat_words": F.col("_counts.r"), "n_dup_lines": F.col("_lines.d"), "_n_lines": F.col("_lines.n")})
    n = F.col("n_words")
    fails = {
        "short": n < 10,
        "repeats": 100 * F.col("n_repeat_words") > 20 * n,
        "symbols": F.col("n_symbols") > n,
        "dup_lines": 100 * F.col("n_dup_lines") > 30 * F.col("_n_lines"),
        "word_length": (F.col("word_chars") < 2 * n) | (F.col("word_chars") > 15 * n),
    }
    out = out.withColumns({f"fails_{k}": fails[k] for k in RULES})
    return out.withColumn("base_failed", F.col("fails_short") | F.col("fails_repeats")).drop("_counts", "_lines", "_n_lines")


def host_rates(measured: DataFrame, host: str = "source") -> DataFrame:
    """One row for each host: host, n_docs, and for each rule the failures, the shrunk rate, the posterior's lower bound
    and the limit.

    The prior of a rule is the beta distribution whose mean is the corpus's rate and whose strength follows from how
    much the hosts' rates differ beyond what chance explains; hosts that don't differ get a strong prior."""
    by = measured.groupBy(F.col(host).alias("host")).agg(F.count("*").alias("n_docs"), *[F.sum(F.col(f"fails_{r}").cast("long")).alias(f"f_{r}") for r in RULES])
    by = staged(by)
    sums = by.agg(F.sum("n_docs").alias("n"), F.sum(1 / F.col("n_docs")).alias("inverse"), F.count("*").alias("hosts"), *[F.sum(f"f_{r}").alias(f"f_{r}") for r in RULES], *[F.sum((F.col(f"f_{r}") / F.col("n_docs")) ** 2).alias(f"q_{r}") for r in RULES], *[F.sum(F.col(f"f_{r}") / F.col("n_docs")).alias(f"s_{r}") for r in RULES]).first()
    told: dict[str, Column] = {}
    for r in RULES:
        mean, strength = prior(sums["n"] or 0, sums["hosts"], sums["inverse"] or 0.0, sums[f"f_{r}"] or 0, sums[f"s_{r}"] or 0.0, sums[f"q_{r}"] or 0.0)
        rate = (F.col(f"f_{r}") + F.lit(mean * strength)) / (F.col("n_docs") + F.lit(strength))
        spread = F.sqrt(rate * (1 - rate) / (F.col("n_docs") + F.lit(strength + 1)))
        told |= {f"rate_{r}": rate, f"surely_{r}": rate - F.lit(SURE) * spread, f"limit_{r}": F.lit(max(LEAST, min(FACTOR * mean, MOST)))}
    return by.withColumns(told)


def prior(n: int, hosts: int, inverse: float, failures: int, rates: float, squares: float, weakest: float = 2.0, strongest: float = 1000.0) -> tuple[float, float]:
    """Mean and strength (alpha + beta) of the beta prior, by moments, from sums over the hosts."""
    if not n:
        return 0.0, strongest
    mean = failures / n
    spread = squares / hosts - 2 * mean * rates / hosts + mean * mean
    chance = mean * (1 - mean)
    between = spread - chance * inverse / hosts
    strength = chance / between - 1 if between > 0 else strongest
    return mean, min(max(strength, weakest), strongest)


def bad_hosts(measured: DataFrame, host: str = "source") -> DataFrame:
    """The hosts that as good as certainly fail some rule more often than its limit: column host."""
    bad = [F.col(f"surely_{r}") > F.col(f"limit_{r}") for r in RULES]
    return host_rates(measured, host).filter(functools.reduce(lambda a, b: a | b, bad)).select("host")


def _marked(df: DataFrame, bad: DataFrame, host: str) -> DataFrame:
    """Adds _bad_host. The list of hosts is broadcast only if it was counted and is short."""
    bad = staged(bad.select(F.col("host").alias("_host"), F.lit(True).alias("_bad")))
    bad = F.broadcast(bad) if bad.count() <= BROADCAST_HOSTS else bad
    return df.join(bad, F.col(host).eqNullSafe(F.col("_host")), "left").withColumn("_bad_host", F.coalesce("_bad", F.lit(False))).drop("_host", "_bad")


def verdicts(docs: DataFrame, key: str = "doc_id", text: str = "text", host: str = "source") -> DataFrame:
    """key, host, the measures, base_failed and kept for each row. The measures are taken once and written to the
    shared folder, so that texts are never shuffled."""
    columns = [F.col(key), F.col(host), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", *[f"fails_{r}" for r in RULES]]
    measured = staged(measure(docs.select(key, text, host), text).select(*columns))
    out = _marked(measured, bad_hosts(measured, host), host)
    return out.withColumn("kept", ~F.col("base_failed") & ~F.col("_bad_host")).drop("_bad_host")


def keep_good(docs: DataFrame, text: str = "text", host: str = "source") -> DataFrame:
    """The rows of documents that no rule and no host verdict rejects, with the columns of `docs`. The measures are taken
    once: they are written with the rows that pass the document's own rules, and host verdicts choose among these."""
    judged = measure(docs.select(F.struct(*docs.columns).alias("_row"), F.col(text).alias("_text"), F.col(host).alias("_host_of")), "_text")
    row = F.when(~F.col("base_failed"), F.col("_row")).alias("_row")
    rated = staged(judged.select("_host_of", *[f"fails_{r}" for r in RULES], "base_failed", row))
    out = _marked(rated.filter(~F.col("base_failed")).select("_host_of", "_row"), bad_hosts(rated, "_host_of"), "_host_of")
    return out.filter(~F.col("_bad_host")).select("_row.*")
