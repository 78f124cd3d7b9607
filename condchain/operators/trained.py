"""Generators that are trained on each table: autoencoder, adversarial and diffusion, in numpy.

They are baselines: each learns from at most ``max_rows`` rows, those of smallest hash, which come to the driver
(the bound holds at every size), and then makes any number of rows in tasks of their own. A row is a
function of its uid and the seed. Numbers become normal scores by a quantile grid, classes
one column each; classes beyond ``most_classes`` are never made. Nulls are a class, or the middle of a number's range.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.functions.encode import NULL
from condchain.functions.rng import u01
from condchain.operators.chain import _restored
from condchain.sources.schema import TableSpec


def _scores(p: np.ndarray) -> np.ndarray:
    """Inverse normal of p by its logistic approximation; only its order and rough shape matter here."""
    p = p.clip(1e-3, 1 - 1e-3)
    return np.log(p / (1 - p)) / 1.702


class Codec:
    """A table as a matrix and back."""

    def __init__(self, frame, spec: TableSpec, most_classes: int = 64):
        self.numbers = [c.name for c in spec.columns if not c.discrete]
        self.classes = {c.name: list(frame[c.name].astype(object).where(frame[c.name].notna(), NULL).astype(str).value_counts().index[:most_classes]) for c in spec.columns if c.discrete}
        grid = np.linspace(0, 1, 201)
        self.grids = {n: np.quantile(frame[n].dropna().astype(float), grid) if frame[n].notna().any() else np.zeros(201) for n in self.numbers}
        self.width = len(self.numbers) + sum(map(len, self.classes.values()))

    def encode(self, frame) -> np.ndarray:
        parts = []
        for n in self.numbers:
            x, grid = frame[n].astype(float).to_numpy(), self.grids[n]
            p = (np.searchsorted(grid, x, "left") + np.searchsorted(grid, x, "right")) / (2 * len(grid))
            parts.append(np.where(np.isnan(x), 0.0, _scores(p))[:, None])
        for n, values in self.classes.items():
            text = frame[n].astype(object).where(frame[n].notna(), NULL).astype(str).to_numpy()
            parts.append((text[:, None] == np.array(values, object)[None, :]).astype(float))
        return np.concatenate(parts, axis=1)

    def blocks(self):
        at = len(self.numbers)
        for n, values in self.classes.items():
            yield n, values, slice(at, at + len(values))
            at += len(values)

    def decode(self, made: np.ndarray, rng) -> dict[str, list]:
        """Numbers from scores; of each column of classes one drawn by its weights."""
        out = {}
        for i, n in enumerate(self.numbers):
            p = 1 / (1 + np.exp(-1.702 * made[:, i].clip(-6, 6)))
            out[n] = np.interp(p, np.linspace(0, 1, 201), self.grids[n]).round(6).tolist()
        for n, values, at in self.blocks():
            upto = made[:, at].clip(1e-9).cumsum(axis=1)
            k = (upto < rng.random(len(made))[:, None] * upto[:, -1:]).sum(axis=1)
            out[n] = [values[min(i, len(values) - 1)] for i in k]
        return out


class Net:
    """A perceptron with one hidden layer and Adam."""

    def __init__(self, n_in: int, n_out: int, hidden: int, rng, rate: float = 2e-3):
        self.w = [rng.normal(0, (2 / n_in) ** 0.5, (n_in, hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, (hidden, n_out)), np.zeros(n_out)]
        self.m, self.v, self.t, self.rate = [0.0 * w for w in self.w], [0.0 * w for w in self.w], 0, rate

    def __call__(self, x):
        self.x = x
        self.h = np.maximum(x @ self.w[0] + self.w[1], 0)
        return self.h @ self.w[2] + self.w[3]

    def back(self, d, learn: bool = True):
        """Takes a step against the gradient ``d`` of the output; returns the gradient of the input."""
        inner = (d @ self.w[2].T) * (self.h > 0)
        before = inner @ self.w[0].T
        if learn:
            self.t += 1
            for i, g in enumerate((self.x.T @ inner, inner.sum(0), self.h.T @ d, d.sum(0))):
                self.m[i] = 0.9 * self.m[i] + 0.1 * g
                self.v[i] = 0.999 * self.v[i] + 0.001 * g * g
                self.w[i] = self.w[i] - self.rate * (self.m[i] / (1 - 0.9**self.t)) / (np.sqrt(self.v[i] / (1 - 0.999**self.t)) + 1e-8)
        return before


def _softmax(x):
    e = np.exp(x - x.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def _with_classes(codec: Codec, raw: np.ndarray) -> np.ndarray:
    out = raw.copy()
    for _, _, at in codec.blocks():
        out[:, at] = _softmax(raw[:, at])
    return out


def _through_classes(codec: Codec, out: np.ndarray, d: np.ndarray) -> np.ndarray:
    """The gradient before the softmax from that after it."""
    d = d.copy()
    for _, _, at in codec.blocks():
        d[:, at] = out[:, at] * (d[:, at] - (d[:, at] * out[:, at]).sum(axis=1, keepdims=True))
    return d


def _batches(n: int, size: int, steps: int, rng):
    for _ in range(steps):
        yield rng.integers(0, n, min(size, n))


@dataclass(frozen=True)
class Autoencoder:
    """Variational: rows are coded as normal variables and decoded from draws of them."""

    code: int = 8
    hidden: int = 96
    steps: int = 1500
    noise: float = 0.1  # of numbers

    def fit(self, x, codec, rng):
        enc, dec, k = Net(codec.width, 2 * self.code, self.hidden, rng), Net(self.code, codec.width, self.hidden, rng), len(codec.numbers)
        for rows in _batches(len(x), 256, self.steps, rng):
            b = x[rows]
            mu, log = np.split(enc(b), 2, axis=1)
            log = log.clip(-6, 4)
            e = rng.normal(size=mu.shape)
            z = mu + np.exp(log / 2) * e
            out = _with_classes(codec, dec(z))
            d = out - b
            d[:, :k] /= self.noise
            dz = dec.back(d / len(b))
            enc.back(np.concatenate([dz + mu / len(b), dz * e * np.exp(log / 2) / 2 + (np.exp(log) - 1) / (2 * len(b))], axis=1))

        def make(n, rng):
            out = _with_classes(codec, dec(rng.normal(size=(n, self.code))))
            out[:, :k] += rng.normal(size=(n, k)) * self.noise**0.5
            return out

        return make


@dataclass(frozen=True)
class Adversarial:
    """A generator and a critic that tells its rows from real ones, trained in turn. A class of a random discrete column is
    asked for and given to both, so rare classes are learnt too."""

    noise: int = 16
    hidden: int = 96
    steps: int = 1500

    def fit(self, x, codec, rng):
        blocks = [at for _, _, at in codec.blocks()]
        wide = codec.width - len(codec.numbers)
        gen, critic = Net(self.noise + wide, codec.width, self.hidden, rng, 1e-3), Net(codec.width + wide, 1, self.hidden, rng, 1e-3)

        def asked(rows):
            """One column's class of each row."""
            mask = np.zeros((len(rows), wide))
            if blocks:
                pick = rng.integers(0, len(blocks), len(rows))
                for j, at in enumerate(blocks):
                    on = pick == j
                    mask[on, at.start - len(codec.numbers):at.stop - len(codec.numbers)] = x[rows[on]][:, at]
            return mask

        chance = lambda s: 1 / (1 + np.exp(-s.clip(-30, 30)))
        for rows in _batches(len(x), 256, self.steps, rng):
            want, n = asked(rows), len(rows)
            fake = _with_classes(codec, gen(np.concatenate([rng.normal(size=(n, self.noise)), want], axis=1)))
            for part, truth in ((x[rows], 0.9), (fake, 0.0)):
                critic.back((chance(critic(np.concatenate([part, want], axis=1))) - truth) / n)
            d = critic.back((chance(critic(np.concatenate([fake, want], axis=1))) - 1) / n, learn=False)[:, :codec.width]
            gen.back(_through_classes(codec, fake, d))
        shares = x[:, len(codec.numbers):].copy()

        def make(n, rng):
            rows, want = rng.integers(0, len(shares), n), np.zeros((n, wide))
            if blocks:
                pick = rng.integers(0, len(blocks), n)
                for j, at in enumerate(blocks):
                    on, own = pick == j, slice(at.start - len(codec.numbers), at.stop - len(codec.numbers))
                    want[on, own] = shares[rows[on], own]
            return _with_classes(codec, gen(np.concatenate([rng.normal(size=(n, self.noise)), want], axis=1)))

        return make


@dataclass(frozen=True)
class Diffusion:
    """Rows are made of noise in steps, each undoing a share of it that a perceptron tells apart. Classes are numbers until the end."""

    times: int = 40
    hidden: int = 160
    steps: int = 3000

    def fit(self, x, codec, rng):
        x = x.copy()
        x[:, len(codec.numbers):] = 2 * x[:, len(codec.numbers):] - 1
        beta = np.linspace(1e-3, 0.25, self.times)
        alpha, kept = 1 - beta, np.cumprod(1 - beta)
        clock = np.concatenate([np.sin(np.outer(np.arange(self.times), 2.0 ** -np.arange(5))), np.cos(np.outer(np.arange(self.times), 2.0 ** -np.arange(5)))], axis=1)
        net = Net(codec.width + 10, codec.width, self.hidden, rng)
        for rows in _batches(len(x), 256, self.steps, rng):
            t, e = rng.integers(0, self.times, len(rows)), rng.normal(size=(len(rows), codec.width))
            noisy = np.sqrt(kept[t])[:, None] * x[rows] + np.sqrt(1 - kept[t])[:, None] * e
            net.back(2 * (net(np.concatenate([noisy, clock[t]], axis=1)) - e) / len(rows))

        def make(n, rng):
            z = rng.normal(size=(n, codec.width))
            for t in range(self.times - 1, -1, -1):
                e = net(np.concatenate([z, np.tile(clock[t], (n, 1))], axis=1))
                z = ((z - beta[t] / np.sqrt(1 - kept[t]) * e) / np.sqrt(alpha[t])).clip(-8, 8)
                if t:
                    z += np.sqrt(beta[t]) * rng.normal(size=z.shape)
            for _, _, at in codec.blocks():
                z[:, at] = _softmax(8 * z[:, at])
            return z

        return make


def trained(real: DataFrame, spec: TableSpec, method, rows: int | None = None, max_rows: int = 5000, seed: int = 42) -> DataFrame:
    """A synthetic table by a trained ``method``, with uid; as many rows as the real table unless ``rows`` says otherwise.

    An empty table gives no rows. ``real`` has a row_id.
    """
    spark = real.sparkSession
    casts = [F.col(c.name).cast("string" if c.discrete else "double").alias(c.name) for c in spec.columns]
    frame = real.withColumn("_u", u01("row_id", seed, "fit")).orderBy("_u", "row_id").limit(max_rows).select(*casts).toPandas()
    query = real.select(F.col("row_id").cast("string").alias("uid")) if rows is None else spark.range(rows).select(F.col("id").cast("string").alias("uid"))
    types = {c.name: "string" if c.discrete else "double" for c in spec.columns}
    schema = "uid string, " + ", ".join(f"`{n}` {t}" for n, t in types.items())
    if not len(frame):
        return query.where("false").select("uid", *(F.lit(None).cast(t).alias(n) for n, t in types.items())).select("uid", *(_restored(c) for c in spec.columns))
    codec = Codec(frame, spec)
    make = method.fit(codec.encode(frame), codec, np.random.default_rng(seed))

    def run(frames):
        import pandas as pd

        for ids in frames:
            # Rows are made 256 at a time by the hash of their id, so that they depend on nothing else.
            group = ids["uid"].map(lambda u: int(hashlib.md5(f"{u}:{seed}".encode()).hexdigest()[:12], 16))
            out = {n: [] for n in types}
            for s in group:
                rng = np.random.default_rng(s)
                for n, values in codec.decode(make(1, rng), rng).items():
                    out[n] += values
            yield pd.DataFrame({"uid": ids["uid"], **out})

    return query.mapInPandas(run, schema).select("uid", *(_restored(c) for c in spec.columns))


__all__ = ["Adversarial", "Autoencoder", "Codec", "Diffusion", "trained"]
