"""Models against train -> test blocks, sweeps over a parameter, and masking strategies."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.baselines import constant
from offlang.baselines.tfidf_svm import TfidfSvm
from offlang.data.split import undersample
from offlang.eval.metrics import confusion, scores
from offlang.model.predict import score
from offlang.model.trainer import BASELINES, Model, Spec, fit_all

LAMBDAS = RATES = (0.15, 0.3, 0.45, 0.6, 0.75, 0.9)
STRATEGIES = {"offensive": 0.8, "non_offensive": 0.8, "all": 0.3}


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def predictions(model, test: DataFrame, key: str = "doc_id") -> DataFrame:
    if isinstance(model, Model):
        return score(test, model, keep=(key, "label")).select(key, "label", "yhat")
    if isinstance(model, TfidfSvm):
        return model.score(test).select(key, "label", "yhat")
    return model(test).select(key, "label", "yhat")


def train_all(train: DataFrame, spec: Spec, names=("always", "never", "tfidf_svm", *BASELINES), *, start=None) -> dict:
    """Every model of one source corpus, in one setting: the learned ones differ by one switch."""
    learned = [n for n in names if n in BASELINES]
    out = dict(zip(learned, fit_all(train, [spec.but(**BASELINES[n]) for n in learned], start=start), strict=True)) if learned else {}
    for name in names:
        if name in ("always", "never"):
            out[name] = getattr(constant, name)
        elif name == "tfidf_svm":
            out[name] = TfidfSvm.fit(train)
    return {name: out[name] for name in names}


def run(blocks: dict[str, tuple[DataFrame, DataFrame]], spec: Spec, names=("always", "never", "tfidf_svm", *BASELINES), *, average: str = "macro", start: Model | None = None) -> DataFrame:
    """``(block, model, tp, fp, fn, tn, acc, f1, prec, rec)``; training sides are balanced, test sides are not.

    ``start`` is a warm start that the learned models share.
    """
    parts, trained = [], {}
    for block, (train, test) in blocks.items():
        if id(train) not in trained:
            trained[id(train)] = train_all(undersample(train), spec, names, start=start)
        for name, model in trained[id(train)].items():
            parts.append(predictions(model, test).select(F.lit(block).alias("block"), F.lit(name).alias("model"), "label", "yhat"))
    return scores(confusion(union(parts), by=("block", "model")), average)


def sweep(train: DataFrame, test: DataFrame, spec: Spec, param: str, values=LAMBDAS, *, seeds: int = 1) -> DataFrame:
    """``(param, value, seed, ...scores)``: ``param`` is ``lam`` or ``r``."""
    runs = [(v, n) for v in values for n in range(seeds)]
    models = fit_all(undersample(train), [spec.but(**{param: v, "seed": spec.seed + n}) for v, n in runs])
    parts = [predictions(m, test).select(F.lit(param).alias("param"), F.lit(float(v)).alias("value"), F.lit(n).alias("run"), "label", "yhat") for (v, n), m in zip(runs, models, strict=True)]
    return scores(confusion(union(parts), by=("param", "value", "run")))


def repeated(train: DataFrame, test: DataFrame, spec: Spec, names, seeds: int = 5, *, start: Model | None = None) -> DataFrame:
    """``(model, run, ...scores)`` of each model under ``seeds`` seeds; the sides stay the same."""
    runs = [(name, n) for name in names for n in range(seeds)]
    models = fit_all(undersample(train), [spec.but(**BASELINES[name], seed=spec.seed + n) for name, n in runs], start=start)
    parts = [predictions(m, test).select(F.lit(name).alias("model"), F.lit(n).alias("run"), "label", "yhat") for (name, n), m in zip(runs, models, strict=True)]
    return scores(confusion(union(parts), by=("model", "run")))


def strategies(train: DataFrame, test: DataFrame, spec: Spec, lexicon, rates=STRATEGIES) -> DataFrame:
    models = fit_all(undersample(train), [spec.but(strategy=name, r=r, lexicon=tuple(tuple(x) for x in lexicon)) for name, r in rates.items()])
    parts = [predictions(m, test).select(F.lit(name).alias("strategy"), F.lit(r).alias("r"), "label", "yhat") for (name, r), m in zip(rates.items(), models, strict=True)]
    return scores(confusion(union(parts), by=("strategy", "r")))


def noise_band(sweep_rows: DataFrame, value: str = "f1") -> DataFrame:
    """Spread over all values of a sweep: what a single setting can't be told from."""
    return sweep_rows.groupBy("param").agg(F.min(value).alias("least"), F.max(value).alias("most"), F.round(F.max(value) - F.min(value), 6).alias("spread"))
