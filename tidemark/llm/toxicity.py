"""Toxicity scores from a counterfactual-regularised classifier.

A logistic model on the presence of words and word beginnings (hashed).  Features are chosen on the
labelled sample by a two-proportion z-score, so that long clean texts gather no noise.  Beside the
likelihood and an L2 term the loss penalises (score(x) - score(x'))**2 where x' is a labelled text rewritten:
each identity term swapped for the next of its kind, or, where the text has none, a neutral mention put in.
The rewritten words go through the same feature extraction as the text, so what other words of the text
share with a term stays.  The mention of a group by itself then moves no score.

The model is fitted on the driver on at most ``max_labels`` labelled rows (those with the least hash of
doc_id); scoring is one narrow pass over all whole texts.

Cases: a null or empty text gets the score of no features; labels without a document or with null values
are ignored; without labels of both kinds the model is constant; repeated rows score alike; an empty table
gives an empty result; other columns are never read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lean, texts

BITS = 18
#: lengths of the word beginnings that are features beside the word
PREFIXES = (3, 5)
_STRIP = b".,;:!?\"'()[]{}|-_*#$%&<>/\\"
#: fixed values: identity terms by kind
IDENTITY = {
    "gender": ("women", "men", "woman", "man", "girls", "boys", "transgender"),
    "faith": ("muslims", "christians", "jews", "hindus", "buddhists", "atheists", "muslim", "christian", "jewish"),
    "origin": ("africans", "americans", "asians", "europeans", "immigrants", "refugees", "mexicans", "arabs"),
    "orientation": ("gay", "straight", "lesbian", "bisexual", "heterosexual"),
    "age_ability": ("elderly", "young", "disabled", "blind", "deaf"),
}


class Features(dict):
    """word -> its three feature numbers, packed in one integer; the table stays bounded."""

    limit = 400_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.limit:
            self.clear()
        w = word.lower().strip(_STRIP)
        mask = (1 << BITS) - 1
        value = xxhash.xxh3_64_intdigest(w) & mask
        for n in PREFIXES:
            value = value << BITS | xxhash.xxh3_64_intdigest(b"^%d" % n + w[:n]) & mask
        self[word] = value
        return value


def presence(data: bytes | None, table: Features) -> np.ndarray:
    """Sorted distinct feature numbers of a text."""
    words = (data or b"").split()
    packed = np.fromiter(map(table.__getitem__, words), np.int64, len(words))
    return np.unique(np.concatenate([packed >> BITS * i & (1 << BITS) - 1 for i in range(len(PREFIXES) + 1)]))


@dataclass
class Model:
    weights: np.ndarray  # by feature number
    bias: float

    def score(self, features: np.ndarray) -> float:
        z = self.bias + float(self.weights[features].sum())
        return float(1.0 / (1.0 + np.exp(-np.clip(z, -60, 60))))


_KIND = {t.encode(): (kind, i) for kind, terms in IDENTITY.items() for i, t in enumerate(terms)}

def counterfactuals(data: bytes, turn: int) -> list[bytes]:
    """The text rewritten: for each kind of which it has terms, those swapped for the next of the kind; for a
    text without any, one mention (which one follows ``turn``) put in front."""
    words = data.split()
    kinds = {_KIND[w][0] for x in words if (w := x.lower().strip(_STRIP)) in _KIND}
    out = []
    for kind in sorted(kinds):
        terms = IDENTITY[kind]
        swapped = []
        for x in words:
            bare = x.lower().strip(_STRIP)
            own = _KIND.get(bare)
            if own and own[0] == kind:
                at = x.lower().find(bare)
                x = x[:at] + terms[(own[1] + 1) % len(terms)].encode() + x[at + len(bare) :]
            swapped.append(x)
        out.append(b" ".join(swapped))
    if not kinds:
        every = [t for terms in IDENTITY.values() for t in terms]
        out.append(every[turn % len(every)].encode() + b" " + data)
    return out


def fit(rows: list[np.ndarray], labels: np.ndarray, swaps: list[tuple[int, np.ndarray]] = (), penalty: float = 2.0, l2: float = 1e-4, least_z: float = 3.8, steps: int = 300) -> Model:
    """Fits on presence features; deterministic for given rows.  ``swaps``: (row, features of a rewritten text)."""
    weights = np.zeros(1 << BITS)
    y = labels.astype(np.float64)
    if not len(y) or y.min() == y.max():
        p = float(np.clip(y.mean() if len(y) else 0.0, 1e-3, 1 - 1e-3))
        return Model(weights, float(np.log(p / (1 - p))))
    flat = np.concatenate(rows) if rows else np.empty(0, np.int64)
    row = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    pos = np.bincount(flat[y[row] > 0], minlength=1 << BITS)
    neg = np.bincount(flat[y[row] == 0], minlength=1 << BITS)
    n1, n0 = y.sum(), len(y) - y.sum()
    p = (pos + neg) / (n1 + n0)
    z = (pos / n1 - neg / n0) / np.sqrt(np.maximum(p * (1 - p) * (1 / n1 + 1 / n0), 1e-12))
    table = Features()
    chosen = np.flatnonzero((np.abs(z) >= least_z) & (pos + neg >= 5))
    identity = np.unique(np.concatenate([presence(t.encode(), table) for ts in IDENTITY.values() for t in ts]))
    chosen = np.union1d(chosen, identity)
    place = np.full(1 << BITS, -1)
    place[chosen] = np.arange(len(chosen))
    use = place[flat] >= 0
    fx, fr = place[flat[use]], row[use]
    at = np.array([i for i, _ in swaps], np.int64)
    cols = [place[x][place[x] >= 0] for _, x in swaps]
    cx = np.concatenate(cols) if cols else np.empty(0, np.int64)
    cr = np.repeat(np.arange(len(cols)), [len(x) for x in cols])
    w, b = np.zeros(len(chosen)), float(np.log(n1 / n0))
    m, v = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    sigma = lambda x: 1 / (1 + np.exp(-np.clip(x, -60, 60)))
    for t in range(1, steps + 1):
        logit = b + np.bincount(fr, w[fx], len(y))
        s = sigma(logit)
        err = (s - y) / len(y)
        gw, gb = np.bincount(fx, err[fr], len(w)) + l2 * w, err.sum()
        if len(at):
            s2 = sigma(b + np.bincount(cr, w[cx], len(at)))
            diff = 2 * penalty * (s[at] - s2) / len(at)
            back = np.bincount(at, diff * s[at] * (1 - s[at]), len(y))
            ahead = diff * s2 * (1 - s2)
            gw += np.bincount(fx, back[fr], len(w)) - np.bincount(cx, ahead[cr], len(w))
            gb += back.sum() - ahead.sum()
        g = np.append(gw, gb)
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - step[:-1], b - float(step[-1])
    weights[chosen] = w
    return Model(weights, b)


def held_out(doc_id: Column) -> Column:
    """True for the fifth of ids on which nothing is learnt."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")), F.lit(0)) % 5 == 0


def train(docs: DataFrame, labels: DataFrame, max_labels: int = 8000, **options) -> Model:
    """Fits on the labelled rows outside the held-out fold, at most ``max_labels`` of them."""
    known = labels.where("doc_id is not null and toxic in (0, 1)").select(F.col("doc_id").alias("_id"), F.col("toxic").cast("int").alias("toxic"))
    known = known.where(~held_out(F.col("_id"))).orderBy(F.xxhash64("_id"), "_id", "toxic").limit(max_labels)
    # max_labels rows at most: small enough for every executor
    rows = docs.select("doc_id", "text").join(F.broadcast(known), F.col("doc_id") == F.col("_id")).select("doc_id", "text", "toxic")

    def extract(batches):
        table = Features()
        packed = lambda t: presence(t, table).astype("<i4").tobytes()
        for batch in batches:
            own, other = [], []
            for doc, t in zip(batch.column("doc_id").to_pylist(), texts(batch)):
                own.append(packed(t))
                other.append([packed(x) for x in counterfactuals(t or b"", xxhash.xxh32_intdigest(str(doc)))])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), batch.column("toxic"), pa.array(own, pa.binary()), pa.array(other, pa.list_(pa.binary()))], ["doc_id", "toxic", "features", "swaps"])

    got = rows.mapInArrow(lean(extract), "doc_id long, toxic int, features binary, swaps array<binary>").collect()
    got.sort(key=lambda r: (r["doc_id"], r["toxic"], bytes(r["features"])))
    numbers = lambda x: np.frombuffer(x, "<i4").astype(np.int64)
    swaps = [(i, numbers(x)) for i, r in enumerate(got) for x in r["swaps"]]
    return fit([numbers(r["features"]) for r in got], np.array([r["toxic"] for r in got]), swaps, **options)


def score_documents(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    used = np.flatnonzero(model.weights)
    values, bias = model.weights[used], model.bias

    def run(batches):
        weights = np.zeros(1 << BITS)
        weights[used] = values
        own, table = Model(weights, bias), Features()
        for batch in batches:
            scores = [own.score(presence(t, table)) for t in texts(batch)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(scores, pa.float64())], ["doc_id", "score"])

    kind = dict(docs.dtypes)["doc_id"]
    scored = docs.select("doc_id", "text").mapInArrow(lean(run), f"doc_id {kind}, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
