"""Language identification by error-correcting output codes.

Each learned language has a codeword of +1 and -1. For each bit a linear classifier over hashed character n-grams (one to three
letters, words cut at non-letters) is fitted. A text's language is that whose codeword has the least weighted loss against the
classifiers' outputs; the weight of a bit for a language is how well that bit's classifier does on that language when the row in
question is left out of the fit. A text whose best two languages come close is marked ambiguous.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import map_rows, tidy

BINS = 4096
UNKNOWN = "und"


@cache
def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def features(text: str | None) -> np.ndarray | None:
    """Unit vector of the square roots of n-gram counts of the whole text; None if it has no letter."""
    if not text:
        return None
    c = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4")
    letter = _letters()[c]
    if not letter.any():
        return None
    c = np.where(letter, c, 32)
    keep = np.ones(len(c), bool)
    keep[1:] = letter[1:] | letter[:-1]
    c = np.concatenate([[32], c[keep], [32]]).astype(np.uint64)
    two = c[:-1] * np.uint64(0x1F123BB5) + c[1:]
    three = two[:-1] * np.uint64(0x1F123BB5) + c[2:]
    out = np.zeros(BINS)
    for salt, g in ((1, c), (2, two), (3, three)):
        h = ((g + np.uint64(salt << 40)) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(52)
        out += np.bincount(h.astype(np.int64), minlength=BINS)
    out = np.sqrt(out)
    return (out / np.linalg.norm(out)).astype(np.float32)


def codewords(n: int, seed: int = 7) -> np.ndarray:
    """n rows of +1 and -1: all splits of the languages in two for up to seven, else the best of 200 random codes of 10 log2(n) bits."""
    if n <= 1:
        return np.ones((n, 1))
    if n <= 7:
        splits = np.arange(1, 2 ** (n - 1))
        return np.array([[1.0 if i and s >> (i - 1) & 1 else -1.0 for s in splits] for i in range(n)])
    rng, bits, best, far = np.random.default_rng(seed), int(np.ceil(10 * np.log2(n))), None, -1
    for _ in range(200):
        code = rng.choice([-1.0, 1.0], (n, bits))
        apart = (code[:, None] != code[None]).sum(2) + bits * np.eye(n, dtype=int)
        mixed = (np.abs(code.sum(0)) < n).all()
        if mixed and apart.min() > far:
            best, far = code, apart.min()
    return best


@dataclass
class Model:
    languages: list[str]
    code: np.ndarray
    weights: np.ndarray  # of the bits, for each language
    linear: np.ndarray
    sharp: float
    margin: float

    def outputs_to_scores(self, f: np.ndarray, sharp: float | None = None) -> np.ndarray:
        loss = (self.weights[None] * np.exp(-self.code[None] * f[:, None])).sum(2)
        p = np.exp((loss.min(1, keepdims=True) - loss) * (sharp or self.sharp))
        return p / p.sum(1, keepdims=True)

    def predict(self, texts: list[str | None]) -> list[tuple[str, float, bool]]:
        """Language, score from 0 to 1 and whether the text is ambiguous."""
        found = [features(t) for t in texts]
        seen = [i for i, x in enumerate(found) if x is not None]
        out = [(UNKNOWN, 0.0, False)] * len(texts)
        if not seen or not self.languages:
            return out
        p = self.outputs_to_scores(np.stack([found[i] for i in seen]).astype(np.float64) @ self.linear)
        top = np.argsort(-p, axis=1, kind="stable")
        for k, i in enumerate(seen):
            first = p[k, top[k, 0]]
            second = p[k, top[k, 1]] if p.shape[1] > 1 else 0.0
            out[i] = self.languages[top[k, 0]], float(first), bool(first - second < self.margin)
        return out


def fit(x: np.ndarray, labels: list[str], ridge: float = 0.3, margin: float = 0.2) -> Model:
    languages = sorted(set(labels))
    code = codewords(len(languages))
    if len(languages) < 2:
        return Model(languages, code, np.ones_like(code), np.zeros((BINS, code.shape[1])), 1.0, 0.0)
    at = np.array([languages.index(x) for x in labels])
    y = code[at]
    inverse = (x @ x.T).astype(np.float64)
    inverse[np.diag_indices(len(x))] += ridge
    inverse = np.linalg.inv(inverse)
    dual = inverse @ y
    left_out = y - dual / np.diag(inverse)[:, None]  # what a fit without the row says of it
    right = np.stack([(np.sign(left_out[at == i]) == code[i]).mean(0) for i in range(len(languages))])
    weights = np.maximum(right, 1e-3) / np.maximum(right, 1e-3).sum(1, keepdims=True)
    model = Model(languages, code, weights, (x.T @ dual.astype(x.dtype)).astype(np.float64), 1.0, margin)
    grid = 2.0 ** np.arange(0, 8)
    model.sharp = float(max(grid, key=lambda s: np.log(np.maximum(model.outputs_to_scores(left_out, s)[np.arange(len(at)), at], 1e-9)).mean()))
    return model


def train(docs: DataFrame, usable: Column, key: str = "doc_id", text: str = "text", lang: str = "lang", max_rows: int = 1600) -> Model:
    """Fits on a sample of the usable rows: about ``max_rows`` rows in all, as many of each language where it has them.

    Which rows are taken follows from a hash of their id. The driver gets their features, 8 KB a row.
    """
    rows = docs.where(usable & docs[lang].isNotNull() & docs[text].isNotNull()).select(docs[key].alias("key"), docs[text].alias("text"), docs[lang].alias("lang"))
    counts = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}  # as many rows as languages
    if not counts:
        return fit(np.empty((0, BINS)), [])
    share = {k: min(1.0, max_rows / len(counts) / n) for k, n in counts.items()}
    wanted = F.create_map(*[F.lit(v) for kv in share.items() for v in kv])
    draw = F.pmod(F.xxhash64(F.lit(11), "key"), F.lit(1_000_000)) / 1e6
    sample = rows.where(draw < wanted[F.col("lang")])

    def run(cols: dict[str, list]) -> dict[str, list]:
        x = [(k, v, features(t)) for k, v, t in zip(cols["key"], cols["lang"], cols["text"], strict=True)]
        x = [r for r in x if r[2] is not None]
        return {"key": [str(r[0]) for r in x], "lang": [r[1] for r in x], "x": [r[2].astype(np.float16).tobytes() for r in x]}

    got = sorted(map_rows(sample, run, "key string, lang string, x binary").collect())  # bounded by max_rows
    x, named = np.empty((len(got), BINS), np.float32), [r["lang"] for r in got]
    for i, r in enumerate(got):
        x[i] = np.frombuffer(r["x"], np.float16)
    del got
    model = fit(x, named)
    del x
    tidy()
    return model


def _identified(docs: DataFrame, model: Model, key: str, text: str, keep: tuple[str, ...], with_text: bool) -> DataFrame:
    """As ``identify``, with names of its own: key, text, keep_0 and so on."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    carried = docs.select(docs[key].alias("key"), docs[text].alias("text"), *(docs[c].alias(f"keep_{i}") for i, c in enumerate(keep)))
    names = [c for c in carried.columns if c != "text" or with_text]

    def run(cols: dict[str, list]) -> dict[str, list]:
        found = sent.value.predict(cols["text"])
        return {c: cols[c] for c in names} | {"lang_pred": [x[0] for x in found], "score": [x[1] for x in found], "ambiguous": [x[2] for x in found]}

    kinds = ", ".join(f"{c} {carried.schema[c].dataType.simpleString()}" for c in names)
    return map_rows(carried, run, f"{kinds}, lang_pred string, score double, ambiguous boolean")


def identify(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """One row for each row of ``docs``: key, the columns in ``keep``, lang_pred, score and ambiguous.

    ``und`` with score 0 if the text is null or has no letter. Only the text is looked at, the whole of it. Other columns are
    ignored; repeated rows give repeated results.
    """
    return _identified(docs, model, key, text, keep, False).withColumnsRenamed({"key": key} | {f"keep_{i}": c for i, c in enumerate(keep)})


def keep_identified(docs: DataFrame, model: Model, least_score: float, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows and columns of ``docs`` whose text has a letter and whose best language has ``least_score`` at least."""
    keep = tuple(c for c in docs.columns if c not in (key, text))
    found = _identified(docs, model, key, text, keep, True).where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least_score))
    names = {key: "key", text: "text"} | {c: f"keep_{i}" for i, c in enumerate(keep)}
    return found.select(*(found[names[c]].alias(c) for c in docs.columns))
