"""Language identification with a byte convolutional network trained in numpy.

Bytes are embedded, convolved by filters of several widths, rectified, max-pooled over
a fixed-length window and classified by softmax. A text is cut into windows of WINDOW
bytes (the last is padded); its label is that of the largest mean probability over all
its windows, so whole texts of any length count.

Training takes a bounded, documented sample (Settings.sample_docs documents a
language, one window each at a place set by a hash); the language counts that set the
sampling rates cover all rows. Prediction reads the text alone.

Results: a null text, or one without a letter, is ``und`` with score 0; so is every
text when there is no labelled row to learn from. Rows keep their number; equal texts
get equal labels. Ties go to the label that sorts first.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import letters, tidy, utf8_buffers

WINDOW = 256
#: Stands behind the end of a text; no byte.
PAD = 256
UNKNOWN = "und"


@dataclass(frozen=True)
class Settings:
    """Network and training parameters; sample_docs bounds the labelled documents of one language."""

    widths: tuple[int, ...] = (2, 3, 4)
    filters: int = 8
    embedding: int = 6
    sample_docs: int = 600
    max_languages: int = 1000
    epochs: int = 12
    batch: int = 64
    rate: float = 0.01
    seed: int = 7


class ByteNet:
    """The network; its parameters are arrays, so it travels inside a closure."""

    def __init__(self, labels: list[str], s: Settings) -> None:
        rng = np.random.default_rng(s.seed)
        self.labels, self.widths, self.span = labels, s.widths, max(s.widths)
        n = s.filters * len(s.widths)
        self.mask = np.zeros((self.span, 1, n), np.float32)
        for i, w in enumerate(s.widths):
            self.mask[:w, :, i * s.filters : (i + 1) * s.filters] = 1
        scale = 1 / np.sqrt(self.mask.sum(0, keepdims=True) * s.embedding)
        self.p = {
            "bytes": rng.normal(0, 1, (257, s.embedding)).astype(np.float32),
            "conv": (rng.normal(0, 1, (self.span, s.embedding, n)) * self.mask * scale).astype(np.float32),
            "bias": np.zeros(n, np.float32),
            "out": (rng.normal(0, 1, (n, len(labels))) / np.sqrt(n)).astype(np.float32),
            "base": np.zeros(len(labels), np.float32),
        }

    def _patches(self, windows: np.ndarray) -> np.ndarray:
        """Embedded bytes under the filters at every place: (windows, places, span * embedding)."""
        x = self.p["bytes"][windows]
        view = np.lib.stride_tricks.sliding_window_view(x, self.span, axis=1)
        return np.ascontiguousarray(view.transpose(0, 1, 3, 2)).reshape(len(windows), -1, self.span * x.shape[2])

    def pool(self, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        patches = self._patches(windows)
        conv = patches @ self.p["conv"].reshape(-1, self.p["conv"].shape[2])
        best = conv.argmax(axis=1)
        top = np.take_along_axis(conv, best[:, None, :], 1)[:, 0, :] + self.p["bias"]
        return patches, best, np.maximum(top, 0)

    def probabilities(self, windows: np.ndarray) -> np.ndarray:
        patches = self._patches(windows)
        conv = patches.reshape(-1, patches.shape[2]) @ self.p["conv"].reshape(-1, self.p["conv"].shape[2])
        conv = conv.reshape(len(windows), patches.shape[1], -1)
        z = np.maximum(conv.max(axis=1) + self.p["bias"], 0) @ self.p["out"] + self.p["base"]
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    def gradients(self, windows: np.ndarray, target: np.ndarray) -> dict[str, np.ndarray]:
        patches, best, top = self.pool(windows)
        z = top @ self.p["out"] + self.p["base"]
        z = np.exp(z - z.max(axis=1, keepdims=True))
        z /= z.sum(axis=1, keepdims=True)
        z[np.arange(len(z)), target] -= 1
        z /= len(z)
        g = {"out": top.T @ z, "base": z.sum(0)}
        back = (z @ self.p["out"].T) * (top > 0)
        g["bias"] = back.sum(0)
        # only the place that won the pooling has a gradient
        chosen = np.take_along_axis(patches, best[:, :, None], 1)
        g["conv"] = np.einsum("bf,bfk->kf", back, chosen).reshape(self.p["conv"].shape) * self.mask
        into = np.einsum("bf,sef->bfse", back, self.p["conv"])
        places = windows[np.arange(len(windows))[:, None, None], best[:, :, None] + np.arange(self.span)]
        g["bytes"] = np.zeros_like(self.p["bytes"])
        np.add.at(g["bytes"], places.ravel(), into.reshape(-1, into.shape[3]))
        return g


def window_starts(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the windows of texts laid end to end begin, and the text each belongs to."""
    count = -(-np.diff(at) // WINDOW)
    owner = np.repeat(np.arange(len(count)), count)
    nth = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
    return at[owner] + nth * WINDOW, owner


def windows_at(raw: np.ndarray, start: np.ndarray, end: np.ndarray, span: int) -> np.ndarray:
    """Fixed-length windows from start on; what lies behind the end of their text is PAD."""
    if not len(start):
        return np.empty((0, WINDOW + span - 1), np.int16)
    where = start[:, None] + np.arange(WINDOW + span - 1)
    return np.where(where < end[:, None], raw[np.minimum(where, len(raw) - 1)].astype(np.int16), np.int16(PAD))


def windows_of(raw: np.ndarray, at: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray]:
    """The windows of every text, and the text each belongs to."""
    start, owner = window_starts(at)
    return windows_at(raw, start, at[owner + 1], span), owner


def fit(texts: list[bytes], labels: list[str], settings: Settings) -> ByteNet:
    """Train by Adam on one window a text; deterministic for the same input."""
    names = sorted(set(labels))
    net = ByteNet(names, settings)
    raw = np.frombuffer(b"".join(texts), np.uint8)
    at = np.cumsum([0, *map(len, texts)])
    x, owner = windows_of(raw, at, net.span)
    y = np.array([names.index(v) for v in labels])[owner]
    weight = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.p.items()}
    rng, step = np.random.default_rng(settings.seed), 0
    # the same number of windows of every language in an epoch
    groups = [np.flatnonzero(y == i) for i in range(len(names))]
    most = max((len(g) for g in groups), default=0)
    for _ in range(settings.epochs if most else 0):
        order = np.concatenate([rng.permutation(np.resize(rng.permutation(g), most)) for g in groups if len(g)])
        rng.shuffle(order)
        for i in range(0, len(order), settings.batch):
            part = order[i : i + settings.batch]
            step += 1
            for k, g in net.gradients(x[part], y[part]).items():
                m, v = weight[k]
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                net.p[k] -= settings.rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return net


def train(docs: DataFrame, settings: Settings = Settings(), text: str = "text", lang: str = "lang", key: str = "doc_id") -> ByteNet | None:
    """Fit on a bounded sample of the rows of docs with a label and a text; None if there are none.

    One scan counts the labels; a second keeps each row with the probability that
    gives sample_docs rows a label, chosen by a hash of the key, and cuts one window
    from each at a hashed place. More than max_languages labels raise an error.
    """
    usable = docs.where(F.col(lang).isNotNull() & letters(F.col(text)))
    counts = usable.groupBy(F.col(lang).cast("string").alias("lang")).count().limit(settings.max_languages + 1).collect()
    if not counts:
        return None
    if len(counts) > settings.max_languages:
        raise ValueError(f"over {settings.max_languages} labels")
    rates = F.create_map(*[F.lit(x) for r in counts for x in (r["lang"], min(1.0, settings.sample_docs / r["count"]))])
    drawn = F.pmod(F.xxhash64(F.col(key).cast("string"), F.lit(settings.seed)), F.lit(1 << 30)) / float(1 << 30)
    room = F.greatest(F.length(text) - WINDOW, F.lit(0))
    begin = F.pmod(F.xxhash64(F.lit(settings.seed), F.col(key).cast("string")), room + 1).cast("int") + 1
    rows = (
        usable.where(drawn < rates[F.col(lang).cast("string")])
        .select(F.col(lang).cast("string").alias("lang"), F.substring(F.col(text), begin, F.lit(WINDOW)).alias("text"))
        .collect()
    )
    rows = sorted((r["lang"], r["text"]) for r in rows)
    return fit([t.encode("utf-8", "replace")[:WINDOW] for _, t in rows], [k for k, _ in rows], settings)


#: Windows that go through the network at once.
CHUNK = 16


def predict(docs: DataFrame, net: ByteNet | None, text: str = "text", label: str = "lang_pred", score: str = "score") -> DataFrame:
    """docs with the predicted label and its score, from every window of the whole text; columns of these names are replaced."""
    docs = docs.drop(label, score)
    fields = docs.schema.fields
    has_letter = letters(F.col(text))
    if net is None:
        return docs.select("*", F.lit(UNKNOWN).alias(label), F.lit(0.0).alias(score))
    place = docs.columns.index(text)

    def run(batches):
        for batch in batches:
            for lo in range(0, max(batch.num_rows, 1), 512):
                part = batch.slice(lo, 512)
                raw, at = utf8_buffers(part.column(place))
                total = np.zeros((part.num_rows, len(net.labels)))
                start, owner = window_starts(at)
                for i in range(0, len(start), CHUNK):
                    x = windows_at(raw, start[i : i + CHUNK], at[owner[i : i + CHUNK] + 1], net.span)
                    np.add.at(total, owner[i : i + CHUNK], net.probabilities(x))
                mass = total.sum(axis=1)
                pick = total.argmax(axis=1)
                sure = np.where(mass > 0, total[np.arange(len(pick)), pick] / np.maximum(mass, 1e-30), 0.0)
                names = pa.array([net.labels[i] for i in pick], pa.string())
                yield pa.RecordBatch.from_arrays([*part.columns, names, pa.array(np.clip(sure, 0, 1))], names=[*part.schema.names, label, score])
        tidy()

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + [f"`{label}` string", f"`{score}` double"])
    out = docs.mapInArrow(run, schema)
    known = F.coalesce(has_letter, F.lit(False))
    return out.withColumns({label: F.when(known, F.col(label)).otherwise(UNKNOWN), score: F.when(known, F.col(score)).otherwise(0.0)})


def held_out(key: str = "doc_id") -> Column:
    """Whether a row is kept from training: checksum of its key divisible by 5."""
    return F.coalesce(F.crc32(F.col(key).cast("string")) % 5 == 0, F.lit(False))
