"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages of 64 words. Each passage is encoded by a small network from counts of its characters and the
variety of its words; gated attention weighs the passages; the weighted sum of their codes is scored. Only document labels are known
in training, so the attention learns by itself which passages tell.
"""

from __future__ import annotations

from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import map_rows, tidy

PASSAGE_WORDS = 64
_KINDS = 8
WIDTH = 128 + _KINDS + 5


@cache
def _kinds() -> np.ndarray:
    """A bin for each code point: ASCII characters have their own, the others one by kind."""
    out = np.full(0x110000, 128, np.uint8)
    for c in range(0x110000):
        s = chr(c)
        out[c] = c if c < 128 else 129 if s.islower() else 130 if s.isupper() else 131 if s.isalpha() else 132 if s.isdigit() else 133 if s.isspace() else 134 if s.isprintable() else 135
    return out


def passages(text: str | None) -> np.ndarray:
    """One row for each passage of the whole text; one row of zeros if it has no word."""
    words = text.split() if text else []
    n = -(-len(words) // PASSAGE_WORDS)
    if not n:
        return np.zeros((1, WIDTH), np.float32)
    chunks = [words[i * PASSAGE_WORDS : (i + 1) * PASSAGE_WORDS] for i in range(n)]
    joined = [" ".join(c) for c in chunks]
    size = np.array([len(x) for x in joined])
    c = _kinds()[np.frombuffer("".join(joined).encode("utf-32-le", "surrogatepass"), "<u4")]
    counts = np.bincount(np.repeat(np.arange(n), size) * (128 + _KINDS) + c, minlength=n * (128 + _KINDS)).reshape(n, -1)
    out = np.zeros((n, WIDTH), np.float32)
    out[:, : 128 + _KINDS] = np.sqrt(counts / size[:, None])
    for i, w in enumerate(chunks):
        kinds = set(w)
        out[i, 128 + _KINDS :] = len(kinds) / len(w), sum(a == b for a, b in zip(w, w[1:], strict=False)) / len(w), len(w) / PASSAGE_WORDS, size[i] / len(w) / 10, sum(map(len, kinds)) / len(kinds) / 10
    return out


class Model:
    """Passage encoder, gated attention and scorer; fitted by Adam on the log loss of the document labels."""

    def __init__(self, mean: np.ndarray, spread: np.ndarray, hidden: int = 24, gate: int = 12, seed: int = 5):
        rng = np.random.default_rng(seed)
        put = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s)
        self.mean, self.spread = mean, spread
        self.p = {"encode": put(WIDTH, hidden), "encode0": np.zeros(hidden), "tanh": put(hidden, gate), "gate": put(hidden, gate), "attend": put(gate), "score": put(hidden), "score0": np.zeros(1)}

    def forward(self, x: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, dict]:
        """Scores of the bags whose passages start at ``first``."""
        p, count = self.p, np.diff(np.append(first, len(x)))
        v = {"x": (x - self.mean) / self.spread, "count": count}
        v["h"] = np.tanh(v["x"] @ p["encode"] + p["encode0"])
        v["t"], v["g"] = np.tanh(v["h"] @ p["tanh"]), 1 / (1 + np.exp(-v["h"] @ p["gate"]))
        e = (v["t"] * v["g"]) @ p["attend"]
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, first), count))
        v["a"] = e / np.repeat(np.add.reduceat(e, first), count)
        v["z"] = np.add.reduceat(v["a"][:, None] * v["h"], first)
        return 1 / (1 + np.exp(-(v["z"] @ p["score"] + p["score0"]))), v

    def gradients(self, y: np.ndarray, s: np.ndarray, v: dict, first: np.ndarray, decay: float) -> dict:
        p, g = self.p, {}
        d = (s - y) / len(y)
        g["score"], g["score0"] = v["z"].T @ d, d.sum(keepdims=True)
        dz = np.repeat(d[:, None] * p["score"][None], v["count"], axis=0)
        da = (dz * v["h"]).sum(1)
        de = v["a"] * (da - np.repeat(np.add.reduceat(v["a"] * da, first), v["count"]))
        g["attend"] = (v["t"] * v["g"]).T @ de
        du = de[:, None] * p["attend"][None]
        dt, dg = du * v["g"] * (1 - v["t"] ** 2), du * v["t"] * v["g"] * (1 - v["g"])
        g["tanh"], g["gate"] = v["h"].T @ dt, v["h"].T @ dg
        dh = (v["a"][:, None] * dz + dt @ p["tanh"].T + dg @ p["gate"].T) * (1 - v["h"] ** 2)
        g["encode"], g["encode0"] = v["x"].T @ dh, dh.sum(0)
        return {k: g[k] + decay * p[k] for k in p}

    def scores(self, bags: list[np.ndarray]) -> np.ndarray:
        first = np.cumsum([0] + [len(b) for b in bags[:-1]])
        return self.forward(np.concatenate(bags).astype(np.float64), first)[0]


def fit(bags: list[np.ndarray], labels: np.ndarray, rounds: int = 30, batch: int = 64, step: float = 0.01, decay: float = 1e-4, seed: int = 3) -> Model:
    """Without rows, or with one label only, the model gives that label's share (one half without rows)."""
    if not bags:
        model = Model(np.zeros(WIDTH), np.ones(WIDTH), seed=seed)
        model.p["score"][:] = 0
        return model
    x = np.concatenate(bags)
    model = Model(x.mean(0, dtype=np.float64), x.std(0, dtype=np.float64) + 0.01, seed=seed)
    del x
    model.p["score0"][:] = np.log((labels.mean() + 0.01) / (1.01 - labels.mean()))
    rng, t = np.random.default_rng(seed), 0
    m = {k: np.zeros_like(v) for k, v in model.p.items()}
    s = {k: np.zeros_like(v) for k, v in model.p.items()}
    for _ in range(rounds):
        order = rng.permutation(len(bags))
        for i in range(0, len(order), batch):
            own = order[i : i + batch]
            first = np.cumsum([0] + [len(bags[j]) for j in own[:-1]])
            out, v = model.forward(np.concatenate([bags[j] for j in own]).astype(np.float64), first)
            t += 1
            for k, g in model.gradients(labels[own], out, v, first, decay).items():
                m[k], s[k] = 0.9 * m[k] + 0.1 * g, 0.999 * s[k] + 0.001 * g * g
                model.p[k] -= step * (m[k] / (1 - 0.9**t)) / (np.sqrt(s[k] / (1 - 0.999**t)) + 1e-8)
    return model


def train(docs: DataFrame, labels: DataFrame, usable: Column, key: str = "doc_id", text: str = "text", label: str = "quality", max_rows: int = 2400, max_passages: int = 320) -> Model:
    """Fits on a sample of the usable labelled rows: about ``max_rows`` rows in all, half of each label where there are as many.

    ``usable`` is over the labels' columns. Which rows are taken follows from a hash of their id. Labels other than 0 and 1 are left out. The driver
    gets the sample's passages, about 280 bytes each; of a text with more than ``max_passages`` (20,000 words) as many, evenly spaced, so that very long texts don't grow the sample. Scores
    are of whole texts. Without labels, or without usable ones, the model gives one half.
    """
    known = labels.where(usable & labels[label].isin(0, 1)).select(labels[key].alias("key"), labels[label].cast("int").alias("label"))
    counts = {r["label"]: r["count"] for r in known.groupBy("label").count().collect()}
    if not counts:
        return fit([], np.empty(0))
    wanted = F.create_map(*[F.lit(v) for k, n in counts.items() for v in (k, min(1.0, max_rows / len(counts) / n))])
    draw = F.pmod(F.xxhash64(F.lit(13), "key"), F.lit(1_000_000)) / 1e6
    sample = known.where(draw < wanted[F.col("label")]).groupBy("key").agg(F.max("label").alias("label"))
    # about max_rows rows of two numbers, whatever the size of the tables
    rows = docs.select(docs[key].alias("key"), docs[text].alias("text")).join(F.broadcast(sample), "key")

    def sampled(text: str | None) -> bytes:
        x = passages(text)
        x = x if len(x) <= max_passages else x[np.linspace(0, len(x) - 1, max_passages).astype(int)]
        return x.astype(np.float16).tobytes()

    def run(cols: dict[str, list]) -> dict[str, list]:
        return {"key": [str(k) for k in cols["key"]], "label": cols["label"], "x": [sampled(t) for t in cols["text"]]}

    got = sorted(map_rows(rows, run, "key string, label int, x binary").collect())
    bags, known = [np.frombuffer(r["x"], np.float16).reshape(-1, WIDTH).astype(np.float32) for r in got], np.array([r["label"] for r in got], float)
    del got
    model = fit(bags, known)
    del bags
    tidy()
    return model


def score(docs: DataFrame, model: Model, threshold: float = 0.3, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: key, score from 0 to 1 (higher: label 1 likelier) and predicted 0 or 1.

    Null and blank texts are one empty passage and get its score. Whole texts of any length; extra columns are ignored; repeated rows give
    repeated results.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(cols: dict[str, list]) -> dict[str, list]:
        s = sent.value.scores([passages(t) for t in cols["text"]])
        return {"key": cols["key"], "score": s, "predicted": (s >= threshold).astype(np.int32)}

    kind = docs.schema[key].dataType.simpleString()
    return map_rows(docs.select(docs[key].alias("key"), docs[text].alias("text")), run, f"key {kind}, score double, predicted int").withColumnRenamed("key", key)
