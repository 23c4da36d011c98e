"""Quality classifier: weak labels by expectation-maximisation, then a hashed linear scorer.

Heuristic labellers vote good, bad or abstain on every document. Only counts of
vote patterns reach the driver (3 to the number of labellers at most); EM finds
the prior and each labeller's rates given the class, hence a posterior for each
pattern. Posteriors of a bounded sample train a logistic scorer on hashed words
and token shapes, and the scorer rates every document.

Defined results: null texts and texts without tokens score 0 and are rejected;
repeated rows score alike; with one class only, or an empty table, the scorer
is not trained and scores are the posteriors' (no rows for an empty table);
extra columns pass through ``keep``.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import text_of

#: Documents that train the scorer, about; hash slots of its features.
SAMPLE, SLOTS = 4000, 4096

#: How often, at least, a labeller is right that only votes bad. Without such a bound the model may take a rare kind of
#: bad text, good in every other respect, for an error of the one labeller that sees it.
TRUST = 0.9

# Frequent function words of four languages.
FUNCTION_WORDS = "the of and to in a is that it for on with as are this be by der die und das in zu den mit von ist ein nicht für auf sich le la les de des et un une du en que qui est pour dans par el los las y una por con se no su"


def _stats(text: Column) -> dict[str, Column]:
    n = F.greatest(F.regexp_count(text, F.lit(r"\S+")), F.lit(1)).cast("double")
    stop = "|".join(dict.fromkeys(FUNCTION_WORDS.split()))
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.length(x) > 40)
    return {
        "tokens": n,
        "marks": F.regexp_count(text, F.lit(r"[#$%&*@^~=]{2,}")) / n,
        "bars": F.regexp_count(text, F.lit(r"\s[|/\\<>]+\s")) / n,
        "shouts": F.regexp_count(text, F.lit(r"(?<!\S)[A-ZÀ-Þ]{2,}")) / n,
        "bangs": F.regexp_count(text, F.lit(r"[!?]{2,}")) / n,
        "stops": F.regexp_count(text, F.lit(rf"(?<!\S)(?:{stop})(?!\S)")) / n,
        "ends": F.regexp_count(text, F.lit(r"[^\s\W][.!?](?:\s|$)")) / n,
        "repeats": F.regexp_count(text, F.lit(r"(?<!\S)(\S{1,40}+)(?:\s\1){4,}(?!\S)")).cast("double"),
        "unique": F.when(F.size(lines) > 3, F.size(F.array_distinct(lines)) / F.size(lines)).otherwise(1.0),
    }


def _vote(good: Column, bad: Column) -> Column:
    return F.when(bad, "0").when(good, "1").otherwise("-")


#: Labellers: name to vote on the statistics.
LABELLERS = {
    "marks": lambda s: _vote(s["marks"] < 0.02, s["marks"] > 0.15),
    "bars": lambda s: _vote(s["bars"] < 0.01, s["bars"] > 0.15),
    "shouts": lambda s: _vote(s["shouts"] < 0.05, s["shouts"] > 0.3),
    "bangs": lambda s: _vote(F.lit(False), s["bangs"] > 0.15),
    "stops": lambda s: _vote(s["stops"] > 0.12, (s["stops"] < 0.05) & (s["tokens"] >= 20)),
    "ends": lambda s: _vote((s["ends"] > 0.02) & (s["ends"] < 0.5), (s["ends"] < 0.004) & (s["tokens"] >= 60)),
    "repeats": lambda s: _vote(F.lit(False), s["repeats"] > 0),
    "lines": lambda s: _vote(F.lit(False), s["unique"] < 0.5),
}


def with_votes(docs: DataFrame, text: str, out: str = "votes") -> DataFrame:
    d = docs.withColumn("__s", F.struct(*[c.cast("double").alias(k) for k, c in _stats(text_of(text)).items()]))
    return d.withColumn(out, F.concat(*[f(F.col("__s")) for f in LABELLERS.values()])).drop("__s")


@dataclass
class WeakModel:
    prior: float
    #: for each labeller and class, the rates of "0", "1" and "-"
    rates: list[list[dict[str, float]]]

    def posterior(self, pattern: str) -> float:
        """Probability of good, given the votes."""
        good, bad = math.log(self.prior), math.log(1 - self.prior)
        for v, r in zip(pattern, self.rates, strict=True):
            bad += math.log(r[0][v])
            good += math.log(r[1][v])
        return 1 / (1 + math.exp(min(700.0, max(-700.0, bad - good))))

    def accuracies(self) -> dict[str, float]:
        """How often each labeller is right when it votes."""
        out = {}
        for name, (bad, good) in zip(LABELLERS, self.rates, strict=True):
            right = (1 - self.prior) * bad["0"] + self.prior * good["1"]
            out[name] = right / (right + (1 - self.prior) * bad["1"] + self.prior * good["0"])
        return out


def _trusted(rate: list[dict[str, float]], prior: float) -> list[dict[str, float]]:
    """Rates of a labeller that only ever votes bad, such that at least ``TRUST`` of its votes are right."""
    bad, good = (1 - prior) * rate[0]["0"], prior * rate[1]["0"]
    if good <= (1 - TRUST) * (bad + good) or not 0 < prior < 1:
        return rate
    zero = (min(0.9, TRUST * (bad + good) / (1 - prior)), (1 - TRUST) * (bad + good) / prior)
    return [r | {"0": z, "-": max(1e-6, 1 - z - r["1"])} for r, z in zip(rate, zero, strict=True)]


def expectation_maximisation(counts: dict[str, int], rounds: int = 60) -> WeakModel:
    """Rates of conditionally independent labellers from counts of vote patterns."""
    patterns = sorted(counts)
    m = len(patterns[0]) if patterns else 0
    post = {p: 0.9 * 0.05 ** p.count("0") for p in patterns}  # a bad vote is the rarer and surer sign
    model = WeakModel(0.5, [])
    for _ in range(rounds):
        mass = [sum(counts[p] * (1 - post[p]) for p in patterns), sum(counts[p] * post[p] for p in patterns)]
        rates = []
        for j in range(m):
            cell = [{v: 0.5 for v in "01-"} for _ in range(2)]
            for p in patterns:
                cell[0][p[j]] += counts[p] * (1 - post[p])
                cell[1][p[j]] += counts[p] * post[p]
            rate = [{v: x / (mass[c] + 1.5) for v, x in cell[c].items()} for c in range(2)]
            rates.append(_trusted(rate, mass[1] / max(1e-9, sum(mass))) if all(p[j] != "1" for p in patterns) else rate)
        model = WeakModel(min(1 - 1e-6, max(1e-6, mass[1] / max(1e-9, sum(mass)))), rates)
        post = {p: model.posterior(p) for p in patterns}
    return model


#: Slots that a text is taken to have besides its own, so that short ones stay near the prior.
EXTRA = 20.0


def slots(text: Column, n: int = SLOTS) -> Column:
    """Hash slots of a text's lower-cased tokens and of their shapes, one of each per token."""
    low = F.array_remove(F.split(F.lower(text), r"\s+", -1), "")
    shape = F.regexp_replace(F.regexp_replace(F.regexp_replace(text, "[a-zà-ÿ]+", "a"), "[A-ZÀ-Þ]+", "A"), "[0-9]+", "0")
    slot = lambda seed, x: F.pmod(F.xxhash64(F.lit(seed), x), F.lit(n)).cast("int")
    # a token that repeats the one before it has a slot of its own
    pairs = F.zip_with(low, F.concat(F.array(F.lit("")), low), lambda x, y: F.when(x == y, slot(3, F.lit("repeat"))).when(x.isNotNull(), slot(1, x)))
    own = F.filter(pairs, lambda x: x.isNotNull())
    return F.concat(own, F.transform(F.array_remove(F.split(shape, r"\s+", -1), ""), lambda x: slot(2, x)))


def fit(features: list[np.ndarray], target: np.ndarray, n: int = SLOTS, rounds: int = 300, rate: float = 8.0, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Weights and bias of a logistic scorer of mean slot weight, on soft targets."""
    x = np.zeros((len(features), n), np.float32)
    for i, f in enumerate(features):
        if len(f):
            np.add.at(x[i], f, np.float32(2.0 / (len(f) + EXTRA)))
    w, prior = np.zeros(n, np.float32), min(0.999, max(0.001, float(target.mean())))
    b = np.log(prior / (1 - prior))  # stays: a text with hardly a token keeps to the prior
    speed = np.zeros(n, np.float32)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-(x @ w + b)))
        g = ((p - target) / len(target)).astype(np.float32)
        speed = 0.9 * speed + x.T @ g + decay * w
        w -= rate * speed
    return w.astype(np.float64), float(b)


def score(cells: Column, weights: np.ndarray, bias: float) -> Column:
    """Probability of good."""
    table = F.lit([float(x) for x in weights])
    total = F.aggregate(cells, F.lit(0.0), lambda a, c: a + F.get(table, c))
    return F.when(F.size(cells) == 0, 0.0).otherwise(1 / (1 + F.exp(-(total * 2 / (F.size(cells) + F.lit(EXTRA)) + F.lit(bias)))))


def train(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> tuple[WeakModel, tuple[np.ndarray, float] | None]:
    voted = with_votes(docs.select(F.col(doc_id).alias("id"), F.col(text).alias("t")), "t")
    counts = {r[0]: r[1] for r in voted.groupBy("votes").agg(F.count("*")).collect()}  # 3^8 patterns at most
    model = expectation_maximisation(counts)
    total = sum(counts.values())
    share = F.pmod(F.xxhash64("id", "t"), F.lit(1 << 30)) < int((1 << 30) * min(1.0, sample / max(1, total)))
    picked = voted.filter(share).select("votes", slots(text_of("t")).alias("cells")).toArrow()  # about ``sample`` rows
    target = np.array([model.posterior(v.as_py()) for v in picked.column(0)])
    if not len(target) or target.min() > 0.5 or target.max() < 0.5:
        return model, None
    return model, fit([np.asarray(c.values) if c.values is not None else np.zeros(0, int) for c in picked.column(1)], target)


def rate(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", sample: int = SAMPLE, out: str = "quality_score") -> DataFrame:
    """All columns of ``docs`` and ``out`` (0 to 1)."""
    model, scorer = train(docs, doc_id, text, sample)
    if scorer is None:
        post = with_votes(docs, text, "__votes")
        seen = [r[0] for r in post.select("__votes").distinct().collect()]
        own = F.lit(0.0)
        for v in seen:
            own = F.when(F.col("__votes") == v, model.posterior(v)).otherwise(own)
        return post.withColumn(out, F.when(F.trim(text_of(text)) == "", 0.0).otherwise(own)).drop("__votes")
    d = docs.withColumn("__cells", slots(text_of(text)))
    return d.withColumn(out, score(F.col("__cells"), *scorer)).drop("__cells")


def keep(docs: DataFrame, least: float = 0.5, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Documents that score at least ``least``, with their own columns."""
    rated = rate(docs, doc_id, text, out="__quality")
    return rated.filter(F.col("__quality") >= least).select(*docs.columns)
