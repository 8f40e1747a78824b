"""Quality classifier: attention-based multiple-instance learning over passages.

A document is a bag of passages (windows of its UTF-8 bytes).  Every passage is encoded (byte classes,
their pairs, single signs, and how much of it the document said before) and embedded; gated attention,
tanh(V h) * sigmoid(U h), weighs the embeddings, and the weighted passage representation is scored.
Weights are learned from document labels alone, on a seeded sample of labelled documents that is bounded in
documents and in passages; every passage of a document of the sample is learned from, and scoring reads whole texts.

A null text counts as empty; an empty text is one passage without bytes; repeated rows are scored each;
labels that are null are not learned from; without both labels, every score is the share of label 1 (0.5
without any label); an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, checkpointed

#: Classes of bytes (lower, upper, digit, blank, line end, sentence marks, other ASCII signs, beyond ASCII).
_CLASS = np.full(256, 7, np.uint8)
_CLASS[:128] = 6
for _i, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t", b"\n\r\v\f", b".,;:'\"-()?")):
    _CLASS[list(_chars)] = _i
_SIGNS = list(b"!#$%&*+/<=>@[\\]^_`{|}~.,;:?\"'-()")
GRAM = 12
FEATURES = 64 + len(_SIGNS) + 6


@dataclass(frozen=True)
class MilSpec:
    """``sample`` documents and ``passages`` in all (400 bytes each) bound what is learned from; ``passage`` is the window in bytes."""

    passage: int = 512
    sample: int = 6000
    passages: int = 100_000
    hidden: int = 24
    attention: int = 12
    epochs: int = 30
    rate: float = 0.01
    decay: float = 1e-4
    seed: int = 42


def passages(data: bytes, size: int) -> np.ndarray:
    """One row of features for every window of ``size`` bytes; the last window may be shorter."""
    b = np.frombuffer(data, np.uint8)
    n = max(1, -(-len(b) // size))
    out = np.zeros((n, FEATURES), np.float32)
    if not len(b):
        return out
    bag = np.arange(len(b)) // size
    length = np.bincount(bag, minlength=n).astype(np.float32)
    kind = _CLASS[b].astype(np.int64)
    pair = kind[:-1] * 8 + kind[1:]
    if len(pair):
        out[:, :64] = np.bincount(bag[:-1] * 64 + pair, minlength=n * 64).reshape(n, 64)
    sign = np.full(256, -1)
    sign[_SIGNS] = np.arange(len(_SIGNS))
    at = sign[b]
    seen = at >= 0
    out[:, 64 : 64 + len(_SIGNS)] = np.bincount(bag[seen] * len(_SIGNS) + at[seen], minlength=n * len(_SIGNS)).reshape(n, -1)
    out /= length[:, None]
    np.sqrt(out, out=out)
    at = 64 + len(_SIGNS)
    if len(b) >= GRAM:  # which grams did the document have before? a rolling hash
        h = np.zeros(len(b) - GRAM + 1, np.uint64)
        for k in range(GRAM):
            h = h * np.uint64(0x100000001B3) + b[k : len(b) - GRAM + 1 + k].astype(np.uint64)
        h ^= h >> np.uint64(29)
        first = np.zeros(len(h), bool)
        first[np.unique(h, return_index=True)[1]] = True
        where = bag[: len(h)]
        total = np.bincount(where, minlength=n)
        out[:, at] = np.bincount(where, weights=~first, minlength=n) / np.maximum(total, 1)
        out[:, at + 1] = 1 - first.mean()
    counts = np.bincount(bag * 8 + kind, minlength=n * 8).reshape(n, 8) / length[:, None]
    blanks = counts[:, 3] + counts[:, 4]
    out[:, at + 2] = 1 / (1 + 40 * blanks)
    letters = counts[:, 0] + counts[:, 1] + counts[:, 7]
    out[:, at + 3] = counts[:, 1] / np.maximum(letters, 0.01)
    out[:, at + 4] = counts[:, 6] / np.maximum(blanks, 0.01)
    out[:, at + 5] = np.log1p(len(b)) / 12
    return out


class GatedAttention:
    """The model: embedding, gated attention, score; and its gradient over a batch of bags."""

    def __init__(self, spec: MilSpec):
        g = np.random.default_rng(spec.seed)
        init = lambda *s: g.normal(0, 1 / np.sqrt(s[0]), s)
        self.p = {"W": init(FEATURES, spec.hidden), "b": np.zeros(spec.hidden), "V": init(spec.hidden, spec.attention), "U": init(spec.hidden, spec.attention), "w": init(spec.attention), "c": init(spec.hidden), "d": np.zeros(1)}
        self.mean, self.std = np.zeros(FEATURES), np.ones(FEATURES)

    def forward(self, x: np.ndarray, bag: np.ndarray, bags: int) -> dict:
        """``x``: passages of all bags in order; ``bag``: the number of each one's bag."""
        p = self.p
        x = (x - self.mean) / self.std
        h = np.tanh(x @ p["W"] + p["b"])
        t, s = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
        e = (t * s) @ p["w"]
        top = np.full(bags, -np.inf)
        np.maximum.at(top, bag, e)
        a = np.exp(e - top[bag])
        a /= np.bincount(bag, a, bags)[bag]
        z = np.zeros((bags, h.shape[1]))
        np.add.at(z, bag, a[:, None] * h)
        return {"x": x, "h": h, "t": t, "s": s, "a": a, "z": z, "y": 1 / (1 + np.exp(-np.clip(z @ p["c"] + p["d"], -50, 50)))}

    def gradient(self, f: dict, bag: np.ndarray, error: np.ndarray) -> dict:
        """``error``: derivative of the loss by each bag's logit."""
        p = self.p
        dz = error[:, None] * p["c"]
        dh = f["a"][:, None] * dz[bag]
        da = (f["h"] * dz[bag]).sum(1)
        de = f["a"] * (da - np.bincount(bag, f["a"] * da, len(error))[bag])
        dts = de[:, None] * p["w"]
        dt, ds = dts * f["s"] * (1 - f["t"] ** 2), dts * f["t"] * f["s"] * (1 - f["s"])
        dh += dt @ p["V"].T + ds @ p["U"].T
        dpre = dh * (1 - f["h"] ** 2)
        return {"W": f["x"].T @ dpre, "b": dpre.sum(0), "V": f["h"].T @ dt, "U": f["h"].T @ ds, "w": (f["t"] * f["s"]).T @ de, "c": f["z"].T @ error, "d": error.sum(keepdims=True)}


def train(bags: list[np.ndarray], labels: np.ndarray, spec: MilSpec) -> GatedAttention:
    """Adam on the log loss; order and start are seeded."""
    model, g = GatedAttention(spec), np.random.default_rng(spec.seed)
    every = np.concatenate(bags)
    model.mean, model.std = every.mean(0), every.std(0) + 0.02
    m = {k: np.zeros_like(v) for k, v in model.p.items()}
    v = {k: np.zeros_like(x) for k, x in model.p.items()}
    step, size = 0, 64
    for epoch in range(spec.epochs):
        order = g.permutation(len(bags))
        for at in range(0, len(order), size):
            pick = order[at : at + size]
            bag = np.repeat(np.arange(len(pick)), [len(bags[i]) for i in pick])
            f = model.forward(np.concatenate([bags[i] for i in pick]), bag, len(pick))
            grads = model.gradient(f, bag, (f["y"] - labels[pick]) / len(pick))
            step += 1
            rate = spec.rate * (1 - epoch / spec.epochs)
            for k, d in grads.items():
                d = d + spec.decay * model.p[k]
                m[k] = 0.9 * m[k] + 0.1 * d
                v[k] = 0.999 * v[k] + 0.001 * d * d
                model.p[k] = model.p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
    return model


def learning_sample(docs: DataFrame, labels: DataFrame, spec: MilSpec, label: str = "quality", doc_id: str = "doc_id", text: str = "text") -> list:
    """(label, passages) of the labelled documents of the smallest seeded hashes: ``spec.sample`` of them at most, and
    as many as have ``spec.passages`` in all; a document is in with all its passages or not at all.

    Ids whose crc32 modulo 3 is 1 are held out.  Of rows that share an id, the text of the smallest hash counts.
    """
    bound_batches(docs.sparkSession)
    chosen = labels.where(F.col(label).isin(0, 1) & (F.crc32(F.col(doc_id).cast("string")) % 3 != 1)).groupBy(F.col(doc_id).alias("__id")).agg(F.max(label).cast("int").alias("__label"))
    chosen = checkpointed(chosen.orderBy(F.xxhash64("__id", F.lit(spec.seed)), "__id").limit(spec.sample))
    rows = docs.select(F.col(f"`{doc_id}`").alias("__d"), F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).alias("__t"))
    rows = rows.join(F.broadcast(chosen), F.col("__d") == F.col("__id"))
    hashed = F.struct(F.xxhash64("__t").alias("h"), F.octet_length("__t").alias("n"))
    sizes = rows.groupBy("__id").agg(F.min(hashed).alias("m")).select("__id", "m.h", "m.n").orderBy(F.xxhash64("__id", F.lit(spec.seed)), "__id").collect()
    size, left, fits = spec.passage, spec.passages, []
    for r in sizes:  # spec.sample rows at most
        n = max(1, -(-r["n"] // size))
        if n <= left:
            left -= n
            fits.append((r["__id"], r["h"]))
    if not fits:
        return []
    kept = docs.sparkSession.createDataFrame(fits, f"__k {chosen.schema['__id'].dataType.simpleString()}, __h long")
    one = rows.join(F.broadcast(kept), (F.col("__id") == F.col("__k")) & (F.xxhash64("__t") == F.col("__h")))
    one = one.groupBy("__id", "__label").agg(F.first("__t").alias("__t"))

    def encode(batches):
        for batch in batches:
            out = [passages(t.encode(), size).astype(np.float32).tobytes() for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.binary())], names=["id", "label", "x"])

    kind = chosen.schema["__id"].dataType.simpleString()
    found = one.mapInArrow(encode, f"id {kind}, label int, x binary").collect()
    return [(r["label"], np.frombuffer(r["x"], np.float32).reshape(-1, FEATURES).astype(np.float64)) for r in sorted(found, key=lambda r: r["id"])]


def fit(docs: DataFrame, labels: DataFrame, spec: MilSpec = MilSpec(), **columns: str) -> GatedAttention | float:
    """A model, or a constant score where there are not both labels to learn from."""
    sample = learning_sample(docs, labels, spec, **columns)
    y = np.array([s[0] for s in sample], float)
    if len(set(y)) < 2:
        return float(y.mean()) if len(y) else 0.5
    return train([s[1] for s in sample], y, spec)


#: Passages that go through the model together; a document of more goes alone.
TOGETHER = 2048


def _scores(texts: list[str | None], model: GatedAttention | float, size: int) -> np.ndarray:
    """Scores of whole texts, many documents at a time."""
    if isinstance(model, float):
        return np.full(len(texts), model)
    out, held, n = [], [], 0

    def flush():
        bag = np.repeat(np.arange(len(held)), [len(x) for x in held])
        out.append(model.forward(np.concatenate(held), bag, len(held))["y"])

    for t in texts:
        x = passages((t or "").encode(), size)
        if held and n + len(x) > TOGETHER:
            flush()
            held, n = [], 0
        held.append(x)
        n += len(x)
    if held:
        flush()
    return np.concatenate(out) if out else np.zeros(0)


def score(docs: DataFrame, model: GatedAttention | float, spec: MilSpec = MilSpec(), text: str = "text", out: str = "score") -> DataFrame:
    """``docs`` without its text, plus the score of the whole text."""
    bound_batches(docs.sparkSession)
    keep = [c for c in docs.columns if c not in (text, out)]
    source = docs.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").cast("string").alias(text))
    schema = source.select(*[F.col(f"`{c}`") for c in keep], F.lit(0.0).alias(out)).schema
    size = spec.passage

    def work(batches):
        for batch in batches:
            y = _scores(batch.column(batch.num_columns - 1).to_pylist(), model, size)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(y)], names=[*keep, out])

    return source.mapInArrow(work, schema)


def classify(docs: DataFrame, labels: DataFrame, spec: MilSpec = MilSpec()) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every row of ``docs``."""
    model = fit(docs, labels, spec)
    scored = score(docs.select("doc_id", "text"), model, spec)
    return scored.select("doc_id", F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, spec: MilSpec = MilSpec(), text: str = "text") -> DataFrame:
    """``docs`` without the rows that the classifier rejects; one pass, no shuffle."""
    model = fit(docs, labels, spec)
    bound_batches(docs.sparkSession)
    cols, at, size = docs.columns, docs.columns.index(text), spec.passage

    def work(batches):
        for batch in batches:
            good = _scores(batch.column(at).to_pylist(), model, size) >= 0.5
            yield batch.filter(pa.array(good))

    return docs.select(*[F.col(f"`{c}`") for c in cols]).mapInArrow(work, docs.schema)
