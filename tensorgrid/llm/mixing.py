"""Mixing towards target weights with soft domain membership, in DataFrame functions only.

A naive-Bayes classifier fitted on the labelled table gives each document a
posterior over the domains, from telling words and a few style classes.  The
rates of documents are then fitted by projected gradient: the expected token
total of a domain is the sum of rate x tokens x posterior, and the squared
distance of these totals from their targets is lowered under rates of at least
zero, starting from the natural rate of one.  A document's rate depends on its
posterior and the history of residuals alone, so an iteration is one aggregate
over the feature table and sends one number a domain to the driver.

Steps end when all totals are within ``close`` of the targets; where they end
before (the targets cannot be met with rates of at least zero, or take more than
``rounds`` steps) a warning tells the gap that is left.

Defined cases: ties of words are broken by the word; very long texts are read
whole; null text counts as empty (no tokens, any rate meets the targets);
labels of absent documents and null labels are left out; without labels all
posteriors are equal; a null id is scored like any other; repeated rows count as
often as they occur; an empty table gives an empty result; only the named
columns are read.
"""

from __future__ import annotations

import json
import math
import warnings
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, once

#: Domains of the labelled table, in order.
DOMAINS = ("good", "low", "toxic")
#: Labelled rows that the classifier is fitted on at most, those of the least hashed ids.
LABELLED = 4000
#: Telling words kept for each domain, and the share of its labelled documents (5 at least) that must hold one.
TELLING, SUPPORT = 64, 0.05
_STYLES = ("marks", "digits", "length")


def domain_of(labels: DataFrame) -> DataFrame:
    """doc_id and domain: toxic first, then low quality."""
    name = F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 0, "low").when(F.col("quality") == 1, "good")
    return labels.select("doc_id", name.alias("domain")).filter("doc_id is not null and domain is not null")


def _words(text: Column) -> Column:
    """Runs of a-z and non-ASCII characters."""
    return F.split(F.lower(text), r"[\x00-\x60\x7B-\x7F]+")


def _styles(text: Column) -> list[Column]:
    """Style classes: share of junk marks, share of digits, size."""
    n = F.greatest(F.length(text), F.lit(1))
    share = lambda chars: F.regexp_count(text, F.lit(chars)) / n
    level = lambda x: F.when(x == 0, 0).when(x < 0.01, 1).when(x < 0.04, 2).otherwise(3)
    return [level(share(r"[#$%&*|]")).alias("marks"), level(share("[0-9]")).alias("digits"), F.least(F.floor(F.log10(n.cast("double"))), F.lit(5)).cast("int").alias("length")]


class Classifier:
    """Log odds learned from labelled documents: priors, style classes and telling words."""

    def __init__(self, priors: list[float], styles: dict[str, dict[int, list[float]]], words: dict[str, list[float]]):
        self.priors, self.styles, self.words = priors, styles, words

    def posterior(self, text: Column) -> tuple[Column, Column]:
        """Hits among the telling words, and the log score of each domain given them as column ``hits``."""
        lexicon = F.from_json(F.lit(json.dumps(sorted(self.words))), "array<string>")
        return F.array_intersect(_words(text), lexicon), self._scores()

    def _scores(self) -> Column:
        table = F.from_json(F.lit(json.dumps(self.words)), "map<string,array<double>>")
        zero = F.array(*[F.lit(float(p)) for p in self.priors])
        add = lambda a, b: F.zip_with(a, b, lambda x, y: x + y)
        score = F.aggregate("hits", zero, lambda s, w: add(s, F.element_at(table, w)))
        for name, levels in self.styles.items():
            known = F.from_json(F.lit(json.dumps({str(k): v for k, v in levels.items()})), "map<string,array<double>>")
            flat = F.array(*[F.lit(0.0)] * len(self.priors))
            score = add(score, F.coalesce(F.try_element_at(known, F.col(name).cast("string")), flat))
        return score


def fit(docs: DataFrame, labelled: DataFrame, domains: tuple[str, ...] = DOMAINS, most: int = LABELLED, id_col: str = "doc_id", text_col: str = "text") -> Classifier:
    """Naive Bayes on at most ``most`` labelled rows (``doc_id``, ``domain``)."""
    picked = labelled.select(F.col("doc_id").alias("pick"), "domain").dropDuplicates(["pick"]).orderBy(F.xxhash64("pick"), "pick").limit(most)
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("pick"), text.alias("text")).join(F.broadcast(picked), "pick").select("domain", *_styles(F.col("text")), F.array_distinct(_words(F.col("text"))).alias("words"))
    rows = materialise(rows, "labelled")
    total = {r.domain: r.n for r in rows.groupBy("domain").agg(F.count(F.lit(1)).alias("n")).collect()}
    n = [total.get(d, 0) for d in domains]
    priors = [math.log((k + 1) / (sum(n) + len(n))) for k in n]
    styles: dict[str, dict[int, list[float]]] = {}
    for name in _STYLES:
        seen = {(r[name], r.domain): r.n for r in rows.groupBy(name, "domain").agg(F.count(F.lit(1)).alias("n")).collect()}
        levels = sorted({k for k, _ in seen})
        styles[name] = {k: [math.log((seen.get((k, d), 0) + 1) / (m + len(levels))) for d, m in zip(domains, n, strict=True)] for k in levels}
    counts = [F.count(F.when(F.col("domain") == d, 1)).alias(f"n{j}") for j, d in enumerate(domains)]
    per_word = rows.select("domain", F.explode("words").alias("word")).filter("word <> ''").groupBy("word").agg(*counts)
    rate = lambda j: (F.col(f"n{j}") + 0.5) / (n[j] + 1)
    words: dict[str, list[float]] = {}
    absent = [0.0] * len(domains)
    for j in range(len(domains)):
        others = [k for k in range(len(domains)) if k != j]
        rest = reduce(lambda a, b: a + b, [F.col(f"n{k}") for k in others])
        odds = F.log(rate(j)) - F.log((rest + 0.5) / (sum(n[k] for k in others) + 1))
        best = per_word.filter(F.col(f"n{j}") >= max(5, SUPPORT * n[j])).withColumn("odds", odds).filter("odds > 2").orderBy(F.desc("odds"), "word").limit(TELLING)
        for r in best.collect():  # TELLING rows
            words[r.word] = [(r[f"n{k}"] + 0.5) / (n[k] + 1) for k in range(len(domains))]
    # a word counts where it is and where it is not: all are taken as absent first
    for held in words.values():
        absent = [a + math.log1p(-p) for a, p in zip(absent, held, strict=True)]
    words = {w: [math.log(p) - math.log1p(-p) for p in held] for w, held in words.items()}
    return Classifier([a + b for a, b in zip(priors, absent, strict=True)], styles, words)


def features(docs: DataFrame, model: Classifier, id_col: str = "doc_id", text_col: str = "text", *more: str) -> DataFrame:
    """doc_id, tokens (white-space words) and posterior (array over the domains)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    hits, score = model.posterior(F.col("text"))
    tokens = F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")).cast("long")
    rows = docs.select(F.col(id_col).alias("doc_id"), text.alias("text"), *more)
    kept = ["doc_id", *more]
    rows = once(rows, kept, tokens=tokens, hits=hits, **dict(zip(_STYLES, _styles(F.col("text")), strict=True)))
    rows = once(rows, [*kept, "tokens"], score=score)
    rows = once(rows, [*kept, "tokens", "score"], top=F.array_max("score"))
    rows = once(rows, [*kept, "tokens"], weight=F.transform("score", lambda x: F.exp(x - F.col("top"))))
    rows = once(rows, [*kept, "tokens", "weight"], whole=F.aggregate("weight", F.lit(0.0), lambda a, x: a + x))
    return once(rows, [*kept, "tokens"], posterior=F.transform("weight", lambda x: x / F.col("whole")))


def rate(history: list[list[float]], posterior: Column) -> Column:
    """The rate after all steps: each lowers it by the step's weights along the posterior, never below zero."""
    steps = F.from_json(F.lit(json.dumps(history)), "array<array<double>>")
    along = lambda step: F.aggregate(F.zip_with(posterior, step, lambda p, g: p * g), F.lit(0.0), lambda a, x: a + x)
    return F.aggregate(steps, F.lit(1.0), lambda r, step: F.greatest(F.lit(0.0), r - along(step)))


def totals(rows: DataFrame, domains: int, weight: Column) -> list[float]:
    """Expected token total of each domain at the given rates."""
    found = rows.agg(*[F.sum(F.col("tokens") * weight * F.col("posterior")[k]).alias(f"t{k}") for k in range(domains)]).first()
    return [float(x or 0.0) for x in found]


def solve(rows: DataFrame, targets: list[float], rounds: int = 40, close: float = 1e-4) -> list[list[float]]:
    """Steps of projected gradient towards the target totals; empty targets keep the natural rates.

    Domains are weighed by the inverse of their natural size, and the step is the
    inverse of the largest curvature, from one pass over the second moments.
    """
    d = len(targets)
    natural = np.array(totals(rows, d, F.lit(1.0)))
    if natural.sum() == 0:
        return []
    pairs = [(a, b) for a in range(d) for b in range(a, d)]
    found = rows.agg(*[F.sum(F.col("tokens") * F.col("posterior")[a] * F.col("posterior")[b]).alias(f"m{a}_{b}") for a, b in pairs]).first()
    moment = np.zeros((d, d))
    for (a, b), x in zip(pairs, found, strict=True):
        moment[a, b] = moment[b, a] = float(x or 0.0)
    weight = 1 / np.maximum(np.diag(moment), 1e-9 * natural.sum())
    root = np.sqrt(weight)
    step = 1 / max(np.linalg.eigvalsh(root[:, None] * moment * root[None, :]).max(), 1e-12)
    history: list[list[float]] = []
    goal = np.array(targets, dtype=float)
    now = natural
    for k in range(rounds + 1):
        gap = now - goal
        if np.abs(gap).max() <= close * goal.sum():
            break
        if k == rounds:
            warnings.warn(f"after {rounds} steps the totals miss their targets by {np.abs(gap).max() / goal.sum():.2e} of the whole", stacklevel=2)
            break
        history.append([float(x) for x in step * weight * gap])
        now = np.array(totals(rows, d, rate(history, F.col("posterior"))))
    return history


def mix(docs: DataFrame, labelled: DataFrame, shares: dict[str, float], most: int = LABELLED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, tokens, one posterior column a domain, and the fitted rate of every row.

    ``shares`` gives each domain's target as a multiple of its natural expected
    total (0 removes the domain, 1 keeps its size).
    """
    model = fit(docs, labelled, most=most, id_col=id_col, text_col=text_col)
    rows = materialise(features(docs, model, id_col, text_col), "posteriors")
    natural = totals(rows, len(DOMAINS), F.lit(1.0))
    history = solve(rows, [shares.get(d, 1.0) * n for d, n in zip(DOMAINS, natural, strict=True)])
    return rows.select("doc_id", "tokens", *[F.col("posterior")[k].alias(f"p_{d}") for k, d in enumerate(DOMAINS)], rate(history, F.col("posterior")).alias("rate"))


def resample(docs: DataFrame, labelled: DataFrame, shares: dict[str, float], most: int = LABELLED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows, all columns, each repeated by its rate: the whole part always, the rest by a hash of id and text."""
    model = fit(docs, labelled, most=most, id_col=id_col, text_col=text_col)
    names = docs.columns
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), F.col(id_col).alias("id"), F.col(text_col).alias("body"))
    scored = features(whole, model, "id", "body", "row")
    light = materialise(scored.select("tokens", "posterior"), "posteriors")
    natural = totals(light, len(DOMAINS), F.lit(1.0))
    history = solve(light, [shares.get(d, 1.0) * n for d, n in zip(DOMAINS, natural, strict=True)])
    chance = (F.pmod(F.xxhash64(F.col(f"row.{id_col}"), F.col(f"row.{text_col}")), F.lit(1 << 40)) / float(1 << 40)).alias("chance")
    copies = F.floor(rate(history, F.col("posterior")) + chance).cast("int")
    dealt = once(scored, ["row"], copies=copies).filter("copies > 0").select("row", F.explode(F.array_repeat(F.lit(0), F.col("copies"))).alias("again"))
    return dealt.select("row.*")
