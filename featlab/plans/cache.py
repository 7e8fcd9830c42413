"""Model cache for warm starts: least-recently-used, picked by loss on a sample."""

from __future__ import annotations

from collections import OrderedDict
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..functions.losses import Loss
from .solvers import irls, total_loss


@dataclass(frozen=True)
class CachedModel:
    features: tuple[str, ...]
    weights: tuple[float, ...]
    cost: float = 0.0  # of the run that made it

    def on(self, features: tuple[str, ...]) -> np.ndarray:
        """Its weights on another set: shared ones are kept, new ones start at zero, others go."""
        mine = dict(zip(self.features, self.weights, strict=True))
        return np.array([mine.get(f, 0.0) for f in features])


class ModelCache:
    def __init__(self, capacity: int = 64):
        self.capacity = capacity
        self.models: OrderedDict[str, CachedModel] = OrderedDict()

    def put(self, name: str, features: tuple[str, ...], weights, cost: float = 0.0) -> None:
        self.models.pop(name, None)
        self.models[name] = CachedModel(features, tuple(float(w) for w in weights), cost)
        while len(self.models) > self.capacity:
            self.models.popitem(last=False)

    def get(self, name: str) -> CachedModel | None:
        if name in self.models:
            self.models.move_to_end(name)
        return self.models.get(name)

    def losses(self, features: tuple[str, ...], sample: DataFrame, target: str, loss: Loss) -> dict[str, float]:
        """Loss of every cached model on the sample: one pass, one matrix product."""
        if not self.models:
            return {}
        w = np.column_stack([m.on(features) for m in self.models.values()])
        return dict(zip(self.models, total_loss(sample, list(features), target, loss, w).tolist(), strict=True))

    def best(self, features: tuple[str, ...], sample: DataFrame, target: str, loss: Loss) -> tuple[str, np.ndarray] | None:
        found = self.losses(features, sample, target, loss)
        if not found:
            return None
        name = min(found, key=lambda n: (found[n], n))
        return name, self.get(name).on(features)

    def pick(self, policy: str, features: tuple[str, ...], sample: DataFrame | None = None, target: str = "", loss: Loss | None = None, seed: int = 0) -> np.ndarray:
        """Start by policy: random, lowest_loss, same, random_cached, opt (the model whose run was recorded as the fastest, but for
        one of the same set).
        """
        if policy == "lowest_loss":
            found = self.best(features, sample, target, loss)
            if found:
                return found[1]
        others = [m for m in self.models.values() if set(m.features) != set(features)]
        if policy == "opt" and others:
            return min(others, key=lambda m: m.cost).on(features)
        if policy == "same":
            for m in reversed(self.models.values()):
                if set(m.features) == set(features):
                    return m.on(features)
        if policy == "random_cached" and self.models:
            names = list(self.models)
            return self.models[names[int(np.random.default_rng(seed).integers(len(names)))]].on(features)
        return np.random.default_rng(seed).normal(0, 1, len(features))


def warm_from_sample(df: DataFrame, features: tuple[str, ...], target: str, rows: int = 10_000) -> np.ndarray:
    """Start for the full data: the logistic fit on a hashed sample."""
    return irls(hashed_sample(df, rows), [features], target, ridge=1e-6)[0].weights


def warm_from_parent(parent: CachedModel, features: tuple[str, ...]) -> np.ndarray:
    """Start of a stepwise child: its parent's weights on the child's set."""
    return parent.on(features)


def warm_nearby(cache: "ModelCache", features: tuple[str, ...]) -> np.ndarray | None:
    """Start from the cached model that shares most features (ties: the more recent)."""
    best = max(enumerate(cache.models.values()), key=lambda p: (len(set(p[1].features) & set(features)) - 0.5 * len(set(p[1].features) ^ set(features)), p[0]), default=None)
    return best[1].on(features) if best else None


def hashed_sample(df: DataFrame, rows: int = 10_000) -> DataFrame:
    """About ``rows`` rows by their own hash; the sample that cached models are scored on."""
    n = df.count()
    return K.with_draw(df).where(F.col("draw") < min(1.0, rows / max(1, n)))


def scenarios(features: tuple[str, ...], everything: tuple[str, ...], seed: int = 0) -> dict[str, tuple[str, ...]]:
    """Feature sets of earlier models: none, a tenth fewer, one fewer, same, one more, a tenth more, all."""
    rng = np.random.default_rng(seed)
    rest = [f for f in everything if f not in features]
    tenth = max(1, round(0.1 * len(features)))
    drop = set(rng.choice(len(features), min(tenth, len(features) - 1), replace=False).tolist()) if len(features) > 1 else set()
    more = [rest[i] for i in rng.permutation(len(rest))]
    return {
        "none": (), "minus_tenth": tuple(f for i, f in enumerate(features) if i not in drop), "minus_one": features[:-1], "same": features,
        "plus_one": (*features, *more[:1]), "plus_tenth": (*features, *more[:tenth]), "all": tuple(everything),
    }
