"""Quality classifier: a sparse rule ensemble over text statistics, compiled to Spark columns.

Small trees are grown on random parts of a labelled sample; the path to each of their nodes is a
conjunctive rule over statistics.  A lasso-penalised logistic regression over the rules picks a few of
them and their weights, and the result is one column expression: scoring runs no Python.

The statistics are computed from whole texts only (never from ids, languages, sources or labels).
The fit uses at most SAMPLE labelled ids, those of smallest id hash, and of an id that several rows
have the text of smallest hash; the bound is a parameter.

Defined results: null and empty texts have all statistics 0 and get a score; unlabelled rows and
null labels are not learned from, several labels of one id are averaged; with no labels, or one
class only, the score is the share of label 1 (0.5 with none); repeated rows score alike; an
empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SAMPLE, THRESHOLD = 20_000, 0.7


def _share(text: Column, pattern: str, total: Column) -> Column:
    """Share of characters that the complement pattern leaves."""
    return F.length(F.regexp_replace(text, pattern, "")) / F.greatest(total, F.lit(1))


def statistics(text: Column) -> dict[str, Column]:
    t = F.coalesce(text, F.lit(""))
    n = F.length(t)
    words = F.length(F.regexp_replace(t, r"[^\x20\x09-\x0D]++[\x20\x09-\x0D]*+", "w"))
    w = F.greatest(words, F.lit(1))
    return {
        "s_upper": _share(t, r"[^\p{Lu}]++", n),
        "s_symbol": _share(t, r"[^#$%&*@^~<>=+\\]++", n),
        "s_bang": _share(t, r"[^!?]++", n),
        "s_bar": _share(t, r"[^|]++", n),
        "s_digit": _share(t, r"[^0-9]++", n),
        "s_stop": _share(t, r"[^.,;:]++", n),
        "s_lines": _share(t, r"[^\n]++", w),
        "s_word": (n - words) / w,
        "s_again": F.length(F.regexp_replace(t, r"(?<![^\x20\x09-\x0D])([^\x20\x09-\x0D]++)(?=[\x20\x09-\x0D]\1(?![^\x20\x09-\x0D]))|[^\x20\x09-\x0D]++|[\x20\x09-\x0D]++", "$1")) / F.greatest(n, F.lit(1)),
        "s_size": F.log1p(words.cast("double")),
    }


@dataclass
class RuleEnsemble:
    """Rules are tuples of (statistic, at_least, bound); the score is the logistic of their weights."""

    names: list[str]
    rules: list[tuple[tuple[int, bool, float], ...]] = field(default_factory=list)
    weights: list[float] = field(default_factory=list)
    bias: float = 0.0

    def column(self, stats: Column) -> Column:
        """The score over a struct of statistics."""
        total = F.lit(self.bias)
        for rule, w in zip(self.rules, self.weights):
            met = None
            for i, least, bound in rule:
                c = stats[self.names[i]]
                test = (c >= bound) if least else (c < bound)
                met = test if met is None else met & test
            total = total + F.when(met, F.lit(w)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.bias)
        for rule, w in zip(self.rules, self.weights):
            total += w * _met(x, rule)
        return 1 / (1 + np.exp(-total))


def _met(x: np.ndarray, rule) -> np.ndarray:
    ok = np.ones(len(x), np.bool_)
    for i, least, bound in rule:
        ok &= (x[:, i] >= bound) if least else (x[:, i] < bound)
    return ok


def _grow(x, y, rows, rng, depth, cuts, path, rules, least=20):
    """Adds the path of every node below to rules."""
    if depth == 0 or len(rows) < 2 * least or y[rows].min() == y[rows].max():
        return
    best = None
    base = y[rows].mean()
    for i in rng.choice(x.shape[1], size=max(2, int(np.sqrt(x.shape[1])) + 1), replace=False):
        for bound in cuts[i]:
            up = x[rows, i] >= bound
            n = int(up.sum())
            if n < least or len(rows) - n < least:
                continue
            a = y[rows][up].mean()
            b = (base * len(rows) - a * n) / (len(rows) - n)
            gain = n * (a - base) ** 2 + (len(rows) - n) * (b - base) ** 2
            if best is None or gain > best[0]:
                best = (gain, i, float(bound), up)
    if best is None:
        return
    _, i, bound, up = best
    for side, part in ((True, rows[up]), (False, rows[~up])):
        here = (*path, (int(i), side, bound))
        rules[tuple(sorted(here))] = None
        _grow(x, y, part, rng, depth - 1, cuts, here, rules, least)


def _cuts(v: np.ndarray, y: np.ndarray, points: int = 17) -> np.ndarray:
    """Bounds halfway between neighbouring quantiles of either class, and one below all that is
    positive."""
    q = np.unique(np.concatenate([np.quantile(v[y == c], np.linspace(0, 1, points)) for c in (0, 1)]))
    low = v[v > 0]
    return np.unique(np.concatenate(((q[1:] + q[:-1]) / 2, [low.min() / 2] if len(low) else [])))


def _lasso_logistic(m: np.ndarray, y: np.ndarray, penalty: float, rounds: int = 1500) -> np.ndarray:
    """Accelerated proximal gradient over the distinct rows of m; the bias is not penalised."""
    _, first, back = np.unique(np.packbits(m, axis=1), axis=0, return_index=True, return_inverse=True)
    share = np.bincount(back.ravel()) / len(y)
    ones = np.bincount(back.ravel(), y) / len(y)
    design = np.hstack([m[first], np.ones((len(first), 1), np.bool_)]).astype(np.float64)
    k = m.shape[1]
    rate = 4.0 / max(1e-9, np.linalg.eigvalsh(design.T @ (design * share[:, None]))[-1])
    w = np.zeros(k + 1)
    w[-1] = np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6))
    ahead, t = w.copy(), 1.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(design @ ahead, -35, 35)))
        new = ahead - rate * (design.T @ (p * share - ones))
        new[:-1] = np.sign(new[:-1]) * np.maximum(np.abs(new[:-1]) - rate * penalty, 0)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead = new + (t - 1) / t2 * (new - w)
        if np.abs(new - w).max() < 1e-4:
            w = new
            break
        w, t = new, t2
    return w


def learn(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = 60, depth: int = 3, seed: int = 11, penalties=(0.01, 0.003, 0.001)) -> RuleEnsemble:
    if not len(y) or y.min() == y.max():
        share = float(y.mean()) if len(y) else 0.5
        return RuleEnsemble(names, bias=float(np.log((share + 1e-6) / (1 - share + 1e-6))))
    rng = np.random.default_rng(seed)
    cuts = [_cuts(x[:, i], y) for i in range(x.shape[1])]
    rules: dict = {}
    for _ in range(trees):
        _grow(x, y, rng.choice(len(y), size=min(len(y), max(200, min(2500, len(y) // 4))), replace=False), rng, depth, cuts, (), rules)
    rules = list(rules)
    if not rules:
        return RuleEnsemble(names, bias=float(np.log(y.mean() / (1 - y.mean()))))
    m = np.stack([_met(x, r) for r in rules], axis=1)
    check = rng.random(len(y)) < 0.25
    best = None
    for penalty in penalties:
        w = _lasso_logistic(m[~check], y[~check], penalty)
        p = np.clip(1 / (1 + np.exp(-(m[check] @ w[:-1] + w[-1]))), 1e-9, 1 - 1e-9)
        loss = -(y[check] * np.log(p) + (1 - y[check]) * np.log(1 - p)).mean() if check.any() else 0.0
        if best is None or loss < best[0] - 1e-4:
            best = (loss, penalty)
    w = _lasso_logistic(m, y, best[1])
    kept = [i for i in range(len(rules)) if abs(w[i]) > 1e-6]
    return RuleEnsemble(names, [rules[i] for i in kept], [float(w[i]) for i in kept], float(w[-1]))


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text: str = "text", label: str = "quality", learn_from: Column | None = None, sample: int = SAMPLE) -> RuleEnsemble:
    """Learns from at most `sample` labelled rows of docs (learn_from: a condition on the id)."""
    known = labels.select(F.col(id_col).alias("id_"), F.col(label).cast("double").alias("y_")).where("id_ IS NOT NULL AND y_ IS NOT NULL")
    if learn_from is not None:
        known = known.withColumnRenamed("id_", id_col).where(learn_from).withColumnRenamed(id_col, "id_")
    known = known.groupBy("id_").agg(F.avg("y_").alias("y_")).orderBy(F.xxhash64("id_"), "id_").limit(sample)
    stats = statistics(F.col("text_"))
    picked = docs.select(F.col(id_col).alias("id_"), F.col(text).alias("text_")).join(F.broadcast(known), "id_")  # at most `sample` ids
    measured = picked.select("id_", (F.col("y_") >= 0.5).cast("double").alias("y_"), F.xxhash64("text_").alias("tie_"), *(c.alias(n) for n, c in stats.items()))
    # one text an id, so that the bound holds and every run learns from the same rows
    rows = measured.groupBy("id_").agg(F.min(F.struct("tie_", "y_", *stats)).alias("r")).orderBy("id_").select("r.*").toPandas()
    return learn(rows[list(stats)].to_numpy(np.float64), rows["y_"].to_numpy(np.float64), list(stats))


def score(docs: DataFrame, model: RuleEnsemble, text: str = "text", out: str = "score") -> DataFrame:
    """Adds the score (0..1, higher: label 1 likelier); a column of that name is replaced, all
    others are kept. Column expressions
    only, no shuffle."""
    names = [n for n in docs.columns if n != out]
    held = "stats"
    while held in docs.columns:
        held += "_"
    # one-element arrays are exploded so that statistics and score are each computed once, in generated
    # code: neither a projection nor a filter on the score copies what stands below a generator
    stats = F.array(F.struct(*[c.alias(n) for n, c in statistics(F.col(text)).items()]))
    return docs.select(*names, F.explode(stats).alias(held)).select(*names, F.explode(F.array(model.column(F.col(held)))).alias(out))
