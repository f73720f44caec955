"""Cuboids drawn from the mixture's own generative steps, with known parameters.

Every draw is a hash of the seed, the user and the event's number, so any partitioning gives the same events.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

EVENTS = "u long, t int, v long, s int, topic int"


@dataclass(frozen=True)
class Planted:
    """Users, intervals (days), items, topics of both kinds; mean mixing weight; how wide bursts are; share of always-popular noise.

    The first ``noise_items`` items are popular always. Of the others, a third belongs to time topics, each born around its topic's peak.
    """

    users: int = 400
    days: int = 30
    items: int = 600
    k1: int = 6
    k2: int = 10
    mean_lam: float = 0.5
    width: float = 3.0
    noise: float = 0.3
    noise_items: int = 20
    events: int = 60
    spread: float = 6.0
    seed: int = 11

    def parameters(self) -> dict[str, np.ndarray]:
        rng = np.random.default_rng(self.seed)
        noise = np.zeros(self.items)
        noise[: self.noise_items] = 1 / self.noise_items
        rest = np.arange(self.noise_items, self.items)
        timely = rest[: len(rest) // 3]
        steady = rest[len(rest) // 3 :]

        def topics(pool: np.ndarray, k: int) -> np.ndarray:
            out = np.zeros((k, self.items))
            for z, mine in enumerate(np.array_split(rng.permutation(pool), k)):
                out[z, mine] = rng.dirichlet(np.full(len(mine), 0.7))
            return (1 - self.noise) * out + self.noise * noise

        phi, phix = topics(steady, self.k1), topics(timely, self.k2)
        theta = rng.dirichlet(np.full(self.k1, 0.3), self.users)
        peak = (np.arange(self.k2) + 0.5) * self.days / self.k2
        near = np.exp(-0.5 * ((np.arange(self.days)[:, None] + 0.5 - peak) / (self.width / 2)) ** 2) + 1e-9
        lam = rng.beta(self.spread * self.mean_lam, self.spread * (1 - self.mean_lam), self.users)
        return {"phi": phi, "phix": phix, "theta": theta, "ctx": near / near.sum(1, keepdims=True), "lam": lam, "peak": peak}

    def draw(self, first: int, last: int) -> pa.Table:
        """Events of the users [first, last)."""
        p = self.parameters()
        rows = []
        cum = {k: np.cumsum(p[k], 1) for k in ("phi", "phix", "theta", "ctx")}
        for u in range(first, last):
            rng = np.random.Generator(np.random.Philox(key=[self.seed, u]))
            t = rng.integers(0, self.days, self.events)
            s = rng.random(self.events) < p["lam"][u]
            a, b = rng.random(self.events), rng.random(self.events)
            pick = lambda c, x: (c < x[:, None] * c[:, -1:]).sum(1)
            topic = np.where(s, pick(np.broadcast_to(cum["theta"][u], (self.events, self.k1)), a), pick(cum["ctx"][t], a))
            v = np.where(s, pick(cum["phi"][np.minimum(topic, self.k1 - 1)], b), pick(cum["phix"][np.minimum(topic, self.k2 - 1)], b))
            rows.append((np.full(self.events, u), t, v, s.astype(np.int32), topic))
        cols = [np.concatenate(c) for c in zip(*rows)] if rows else [np.zeros(0)] * 5
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32()]
        return pa.Table.from_arrays([pa.array(c.astype(k.to_pandas_dtype())) for c, k in zip(cols, kinds)], names=["u", "t", "v", "s", "topic"])


MOVIES = Planted(mean_lam=0.85, spread=12, width=6, seed=11)
NEWS = Planted(mean_lam=0.35, seed=12)


def sample(spark: SparkSession, spec: Planted, chunk: int = 50) -> DataFrame:
    """Events (u, t, v, s, topic) of all users."""

    def run(batches):
        for b in batches:
            for first in b.column("id").to_pylist():
                yield from spec.draw(first, min(first + chunk, spec.users)).to_batches()

    return spark.range(0, spec.users, chunk, numPartitions=max(1, min(8, spec.users // chunk))).mapInArrow(run, EVENTS)


def cuboid(spark: SparkSession, spec: Planted, days: int = 1) -> DataFrame:
    """Scores by intervals of ``days`` days."""
    return sample(spark, spec).groupBy("u", F.floor(F.col("t") / days).cast("int").alias("t"), "v").agg(F.count(F.lit(1)).cast("double").alias("c"))


def truth(spark: SparkSession, spec: Planted) -> DataFrame:
    return spark.createDataFrame([(u, float(x)) for u, x in enumerate(spec.parameters()["lam"])], "u long, lam double")


def topics(spark: SparkSession, spec: Planted, kind: str = "user") -> DataFrame:
    """(v, p): every item's weight in each planted user or time topic."""
    p = spec.parameters()["phi" if kind == "user" else "phix"].T
    return spark.createDataFrame([(v, row.tolist()) for v, row in enumerate(p)], "v long, p array<double>")


def labels(spark: SparkSession, spec: Planted) -> DataFrame:
    """(v, label): the planted topic that an item belongs to; the items that are popular always share a label."""
    p = spec.parameters()
    own = {}
    for kind in ("phi", "phix"):
        for z, row in enumerate(p[kind]):
            own |= {int(v): f"{'user' if kind == 'phi' else 'time'} {z}" for v in np.flatnonzero(row) if v >= spec.noise_items}
    own |= {v: "always" for v in range(spec.noise_items)}
    return spark.createDataFrame(sorted(own.items()), "v long, label string")


class _Chunk(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        known = {k.lower(): (k, type(v)) for k, v in Planted().__dict__.items()}
        self.spec = Planted(**{known[k.lower()][0]: known[k.lower()][1](v) for k, v in options.items() if k.lower() in known})

    def partitions(self) -> list[_Chunk]:
        n = self.spec.users
        return [_Chunk(a, min(a + 100, n)) for a in range(0, n, 100)]

    def read(self, partition: _Chunk):
        yield from self.spec.draw(partition.first, partition.last).to_batches()


class PlantedSource(DataSource):
    """``spark.read.format("planted")`` with the fields of :class:`Planted` as options."""

    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return EVENTS

    def reader(self, schema) -> _Reader:
        return _Reader(dict(self.options))
