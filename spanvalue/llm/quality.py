"""Quality rules as weak supervision.

Each rule votes *good* or *bad* on a document, or abstains. Documents are counted by
vote pattern (at most ``3 ** rules`` patterns, whatever the size of the corpus),
expectation-maximisation over those counts estimates how often each rule votes which way on
good and on bad documents, and a document stays if its posterior probability of being good
reaches a threshold. One bad vote against many good ones need not cost a document its place.

Features and votes are built-in functions inside one narrow pass; the only shuffle is the
partial aggregate of pattern counts. Nulls and empty texts count as a text of no words;
the caller's columns travel as one struct and come back as they were, whatever their names;
ids may be of any type; repeated rows are judged alike; an empty table gives an empty
result and the prior model.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, cut, spaced_words, text_of

GOOD, BAD, NONE = "g", "b", "-"
FEATURES = (
    "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
    "n_lines", "n_upper", "n_exclaims", "n_bars", "n_function_words",
)

# Frequent function words of English, German, French and Spanish.
FUNCTION_WORDS = (
    "the of and to in is that for with was on are as by this from at be it an a or "
    "der die das und in von zu den mit ist im auf ein eine nicht sich dem des "
    "le la les de des et un une du en que qui dans pour par sur est pas au avec "
    "el los las y que se por con para del una su lo como de la en un"
).split()


def _repeats(words: Column) -> Column:
    """Hashes of the three-word windows, in text order."""
    n = F.size(words)
    return F.when(
        n >= 3,
        F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2))),
    )


def _covered(grams: Column) -> Column:
    """Words under windows found twice or more: sort the hashes, keep those equal to a neighbour, add up the union."""
    placed = F.sort_array(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    return placed


def features(docs: DataFrame, text: str = "text") -> DataFrame:
    """``row`` (a struct of the columns of ``docs``) and the columns of FEATURES (long)."""
    keep = ["row"]
    docs = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(f"`{text}`").alias("text"))
    t = text_of("text")
    one = docs.select(*keep, t.alias("_t"), spaced_words(t).alias("_w"))
    two = one.select(*keep, "_t", "_w", _repeats(F.col("_w")).alias("_g"))
    has = F.size(F.array_distinct("_g")) < F.size("_g")
    three = two.select(*keep, "_t", "_w", F.when(has, _covered(F.col("_g"))).alias("_s"))
    s = F.col("_s")
    same = lambda x, j: F.get(s, j)["h"].eqNullSafe(x["h"])
    at = F.sort_array(F.transform(F.filter(s, lambda x, j: same(x, j - 1) | same(x, j + 1)), lambda x: x["i"]))
    four = three.select(*keep, "_t", "_w", at.alias("_p"))
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    step = lambda a, p: F.struct((a["n"] + F.least(F.lit(3), p + 3 - a["end"])).alias("n"), (p + 3).alias("end"))
    covered = F.when(F.col("_p").isNotNull(), F.aggregate("_p", start, step, lambda a: a["n"]))
    lines = F.filter(F.split("_t", "\n"), lambda x: F.btrim(x, F.lit(SPACES)) != "")
    five = four.select(*keep, "_t", "_w", covered.alias("_c"), lines.alias("_l"))
    c = F.col("_t")
    only = lambda chars: F.length(F.regexp_replace(c, f"[^{chars}]+", ""))
    known = F.array(*[F.lit(w) for w in dict.fromkeys(FUNCTION_WORDS)])
    made = {
        "n_words": F.size("_w"),
        "word_chars": F.length(c) - only(r" \t-\r"),
        "n_symbols": only("#*$%&|<>"),
        "n_dup_lines": F.size("_l") - F.size(F.array_distinct("_l")),
        "n_repeat_words": F.coalesce("_c", F.lit(0)),
        "n_lines": F.size("_l"),
        "n_upper": only("A-Z"),
        "n_exclaims": F.length(c) - F.length(F.replace(c, F.lit("!"), F.lit(""))),
        "n_bars": F.length(c) - F.length(F.replace(c, F.lit("|"), F.lit(""))),
        "n_function_words": F.size(F.array_intersect(known, "_w")),
    }
    return five.select(*keep, *[v.cast("long").alias(k) for k, v in made.items()])


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def _vote(bad: Column, good: Column) -> Column:
    return F.when(bad, F.lit(BAD)).when(good, F.lit(GOOD)).otherwise(F.lit(NONE))


def rules() -> dict[str, Column]:
    """Vote of each rule on the feature columns. Bounds are exact integer comparisons."""
    c = F.col
    n = c("n_words")
    return {
        "length": _vote(n < 50, n >= 80),
        "repeats": _vote(100 * c("n_repeat_words") > 30 * n, 100 * c("n_repeat_words") <= 10 * n),
        "symbols": _vote(100 * c("n_symbols") > 20 * n, 100 * c("n_symbols") <= 5 * n),
        "tables": _vote(100 * c("n_bars") > 10 * n, 100 * c("n_bars") <= n),
        "lines": _vote(100 * c("n_dup_lines") > 30 * c("n_lines"), 100 * c("n_dup_lines") <= 10 * c("n_lines")),
        "shouting": _vote(100 * c("n_upper") > 50 * c("word_chars"), (1000 * c("n_upper") >= 2 * c("word_chars")) & (100 * c("n_upper") <= 10 * c("word_chars"))),
        "exclaims": _vote(100 * c("n_exclaims") > 20 * n, 100 * c("n_exclaims") <= 3 * n),
        "word_length": _vote((c("word_chars") > 15 * n) | (c("word_chars") < 2 * n), (c("word_chars") >= 3 * n) & (c("word_chars") <= 7 * n)),
        "function_words": _vote(
            ((n >= 50) & (c("n_function_words") < 1)) | ((n >= 150) & (c("n_function_words") < 4)),
            (c("n_function_words") >= 8) | ((c("n_function_words") >= 4) & (n < 120)),
        ),
    }


VOTES = GOOD + BAD + NONE
#: Where expectation-maximisation starts: the share of good documents, and the votes (good, bad, none) of any rule on either class.
PRIOR, ON_GOOD, ON_BAD = 0.85, (0.80, 0.05, 0.15), (0.40, 0.30, 0.30)


@dataclass(frozen=True)
class VoteModel:
    """Share of good documents, and how often each rule votes good, bad or not at all on good and on bad documents."""

    names: tuple[str, ...]
    prior: float
    on_good: tuple[tuple[float, float, float], ...]
    on_bad: tuple[tuple[float, float, float], ...]

    def weight(self, k: int, vote: str) -> float:
        """Log odds by which a vote of rule ``k`` moves a document towards good."""
        v = VOTES.index(vote)
        return math.log(self.on_good[k][v] / self.on_bad[k][v])

    @property
    def bias(self) -> float:
        return math.log(self.prior / (1 - self.prior))

    def probability(self, pattern: str) -> float:
        return 1 / (1 + math.exp(-self.bias - sum(self.weight(k, v) for k, v in enumerate(pattern))))

    def column(self, votes: dict[str, Column]) -> Column:
        """Posterior probability of *good* as an expression over vote columns."""
        parts = [F.when(v == GOOD, self.weight(k, GOOD)).when(v == BAD, self.weight(k, BAD)).otherwise(self.weight(k, NONE)) for k, v in enumerate(votes.values())]
        return 1 / (1 + F.exp(-reduce(lambda a, b: a + b, parts, F.lit(self.bias))))


def estimate(counts: dict[str, int], names: tuple[str, ...], steps: int = 200, share: float = 0.02) -> VoteModel:
    """Expectation-maximisation over vote-pattern counts (at most 3 ** rules, on the driver).

    Every rule's votes on either class are free. Pseudo-documents that vote as at the start,
    one in fifty of all for each class, keep the classes apart on corpora without junk; as a
    share of the corpus they weigh alike at every size.
    """
    k = len(names)
    cast = np.array([[VOTES.index(v) for v in p] for p in counts], dtype=int).reshape(-1, k)
    n = np.array(list(counts.values()), dtype=float)
    is_vote = (cast[:, :, None] == np.arange(3)).astype(float)
    start = np.array([[ON_GOOD] * k, [ON_BAD] * k])
    made, prior, held = start, PRIOR, max(1.0, share * n.sum())
    for _ in range(steps):
        logs = (is_vote[None] * np.log(made)[:, None]).sum(axis=(2, 3))
        p = 1 / (1 + np.exp(logs[1] + np.log(1 - prior) - logs[0] - np.log(prior)))
        prior = float((PRIOR * held + (p * n).sum()) / (held + n.sum()))
        new = np.stack([held * s + (w[:, None, None] * is_vote).sum(axis=0) for s, w in zip(start, (p * n, (1 - p) * n), strict=True)])
        new /= new.sum(axis=2, keepdims=True)
        done = np.abs(new - made).max() < 1e-9
        made = new
        if done:
            break
    return VoteModel(names, prior, *(tuple(tuple(map(float, v)) for v in side) for side in made))


def fit(featured: DataFrame) -> VoteModel:
    """Estimate the model on every row; the driver sees vote-pattern counts only."""
    votes = rules()
    rows = featured.groupBy(F.concat(*votes.values()).alias("pattern")).count().collect()
    return estimate({r["pattern"]: r["count"] for r in sorted(rows, key=lambda r: r["pattern"])}, tuple(votes))


def judge(featured: DataFrame, model: VoteModel, threshold: float = 0.5) -> DataFrame:
    """Adds ``p_good``, ``base_failed`` and ``kept``."""
    judged = featured.withColumns({"p_good": model.column(rules()), "base_failed": base_failed()})
    return judged.withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= threshold))


def quality_verdicts(docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: float = 0.5) -> DataFrame:
    """One row per document: key, features, p_good, base_failed, kept."""
    featured = features(docs.select(F.col(f"`{key}`"), F.col(f"`{text}`")), text).select(F.col("row").getField(key).alias("key"), *FEATURES)
    featured = cut(featured)
    return judge(featured, fit(featured), threshold).withColumnRenamed("key", key)


def keep_good(docs: DataFrame, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """The documents that pass, with their own columns. The features are computed once to
    fit and once to filter: cheaper than moving whole texts through a join."""
    model = fit(features(docs.select(F.col(f"`{text}`")), text))
    # the row number keeps the optimiser from copying the features into the filter
    featured = features(docs, text).withColumn("at", F.monotonically_increasing_id())
    return judge(featured, model, threshold).filter(F.col("kept") & (F.col("at") >= 0)).select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
