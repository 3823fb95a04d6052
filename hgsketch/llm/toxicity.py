"""Toxicity by compression distance: two zstandard dictionaries, compared window by window.

zstandard trains one dictionary on windows of ordinary labelled texts and one on toxic windows. Only a few words of a
toxic text are toxic, so the toxic windows to train on are found first: words of toxic texts, in surroundings of their
own, that begin like words which recur in toxic texts and hardly in ordinary ones. Both dictionaries are used on top of
the language's common stock, the ordinary one, which the toxic one has before it. A window's distance is the number of
bytes that the toxic dictionary saves. The greatest distances of a document and its number of windows give its score by
a calibrated logistic rule; 0.5 is the threshold.

Labels are learnt from at most TOXIC and ORDINARY labelled rows (the first by a hash of doc_id; of rows that repeat a
doc_id one), and of each label from no more rows than have BYTES of text together. Their texts are read whole. A quarter
of the rows is held back for the calibration, weighted by the counts over all labels.

Nulls: a null text counts as empty; an empty text is scored like one without distances; a null doc_id stays null and is
held out of nothing. Repeated rows each get a row. Every text is scored whole. Empty table: empty result; without both
labels every score is 0. Other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import durable, mapped
from .words import slices

TOXIC, ORDINARY, BYTES = 2000, 5000, 48_000_000
WINDOW, STRIDE = 6, 3
#: Bytes of the ordinary dictionary, and the length of the parts that it is put together from.
DICTIONARY, PART = 8192, 32
#: The toxic dictionary is trained twice, with longer and shorter parts; the last so many bytes of each training count.
TRAINED, ADDED, ADDED_PARTS = 2048, 1100, (32, 16)
#: Length in bytes of segments (with the space before), and how much more frequent than in ordinary texts.
SHORT, LONG, RATIO = 5, 14, 8
TOP = 3
#: Windows that the ordinary dictionary is trained on, about; bits that remember the surroundings of words.
TRAIN_WINDOWS = 100_000
SEEN_BITS = 1 << 26


def windows(text: str) -> list[bytes]:
    words = text.lower().encode("utf-8", "replace").split()
    return [b" " + b" ".join(words[i : i + WINDOW]) + b" " for i in range(0, max(1, len(words) - WINDOW + STRIDE), STRIDE)] if words else []


def _new_words(texts: Iterable[str]) -> Iterator[set[bytes]]:
    """Each text's words (between spaces) in surroundings that no text before had, so that copies count once.

    Surroundings are kept as bits by a hash, in a table of fixed size.
    """
    seen = bytearray(SEEN_BITS // 8)
    for text in texts:
        own, before = set(), b""
        for word in text.lower().encode("utf-8", "replace").split():
            at = zlib.crc32(before + b" " + word) % SEEN_BITS
            if not seen[at >> 3] & 1 << (at & 7):
                seen[at >> 3] |= 1 << (at & 7)
                own.add(b" " + word + b" ")
            before = word
        yield own


def toxic_windows(toxic: list[str], ordinary: list[str]) -> list[bytes]:
    """One-word windows of toxic texts whose beginning recurs in toxic texts and is RATIO times rarer in ordinary ones.

    A beginning counts once a text. Longer ones are counted where shorter ones recur.
    """
    mine = list(_new_words(toxic))
    n_a, n_b = max(1, sum(map(len, mine))), 1
    least = max(4, 0.006 * len(toxic))
    a: dict[bytes, int] = {}
    for n in range(SHORT, LONG + 1):
        found: Counter = Counter()
        for words in mine:
            found.update({w[:n] for w in words if len(w) >= n and (n == SHORT or w[: n - 1] in a)})
        a |= {s: k for s, k in found.items() if k >= least}
    b: Counter = Counter()
    for words in _new_words(ordinary):
        n_b += len(words)
        b.update({w[:n] for w in words if w[:SHORT] in a for n in range(SHORT, min(len(w), LONG) + 1) if w[:n] in a})
    good = {s for s, n in a.items() if n / n_a >= RATIO * (b[s] + 1) / n_b}
    return [w for words in mine for w in sorted(words) if any(w[:n] in good for n in range(SHORT, LONG + 1))]


def trained(samples: list[bytes], size: int, part: int) -> bytes:
    """A dictionary that zstandard trains on samples; of too few to train on, the samples themselves."""
    import zstandard

    try:
        return zstandard.train_dictionary(size, samples, k=part, d=6).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"".join(sorted(set(samples)))[-size:]


def ordinary_windows(texts: list[str]) -> list[bytes]:
    """About TRAIN_WINDOWS of the texts' distinct windows, chosen by a hash."""
    every = max(1, sum(len(t) for t in texts) // (60 * TRAIN_WINDOWS) * 2)
    return sorted({w for t in texts for w in windows(t) if zlib.crc32(w) % every == 0})


def dictionaries(toxic: list[str], ordinary: list[str]) -> tuple[bytes, bytes]:
    """The toxic and the ordinary dictionary. Without toxic windows the toxic one is empty."""
    found = toxic_windows(toxic, ordinary)
    toxic_ = b"".join(trained(found, TRAINED, part)[-ADDED:] for part in ADDED_PARTS) if found else b""
    return toxic_, trained(ordinary_windows(ordinary), DICTIONARY, PART)


class Model:
    """Both dictionaries and the logistic rule."""

    def __init__(self, toxic: bytes = b"", ordinary: bytes = b"") -> None:
        self.toxic, self.ordinary, self.weights, self.coders = ordinary + toxic, ordinary, None, None

    def __getstate__(self) -> dict:
        return self.__dict__ | {"coders": None}

    def coder(self, content: bytes):
        import zstandard

        plain = {"write_content_size": False, "write_dict_id": False, "write_checksum": False, "format": zstandard.FORMAT_ZSTD1_MAGICLESS}
        params = zstandard.ZstdCompressionParameters.from_level(3, source_size=64, dict_size=len(content), **plain)
        held = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        held.precompute_compress(compression_params=params)
        return zstandard.ZstdCompressor(dict_data=held, compression_params=params).compress

    def features(self, text: str) -> np.ndarray:
        """The greatest distances, and the logarithm of the number of windows."""
        self.coders = self.coders or (self.coder(self.toxic), self.coder(self.ordinary))
        toxic, ordinary = self.coders
        found = windows(text)
        best = sorted((len(ordinary(w)) - len(toxic(w)) for w in found), reverse=True)[:TOP]
        return np.array([*best, *[0] * (TOP - len(best)), np.log1p(len(found))], float)

    def fit(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> None:
        """Logistic regression by Newton's method on scaled features."""
        mean, scale = x.mean(0), x.std(0) + 1e-9
        z = np.column_stack([(x - mean) / scale, np.ones(len(x))])
        w = np.zeros(z.shape[1])
        weight = weight / weight.mean()
        for _ in range(50):
            p = 1 / (1 + np.exp(-z @ w))
            gradient = z.T @ (weight * (p - y)) + 1e-2 * w
            hessian = (z * (weight * p * (1 - p))[:, None]).T @ z + 1e-2 * np.eye(len(w))
            step = np.linalg.solve(hessian, gradient)
            w -= step
            if np.abs(step).max() < 1e-8:
                break
        self.weights = np.append(w[:-1] / scale, w[-1] - (w[:-1] * mean / scale).sum())

    def score(self, text: str | None) -> float:
        if self.weights is None:
            return 0.0
        return float(1 / (1 + np.exp(-np.clip(self.features(text or "") @ self.weights[:-1] + self.weights[-1], -500, 500))))


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fitted(docs: DataFrame, labels: DataFrame) -> Model:
    """A model learnt from the labelled rows that are not held out."""
    labels = labels.filter("toxic in (0, 1) and doc_id is not null").filter(~held_out(F.col("doc_id"))).select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    counts = {r[0]: r[1] for r in labels.groupBy("toxic").count().collect()}
    if len(counts) < 2:
        return Model()
    parts = [labels.filter(F.col("toxic") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n) for k, n in ((1, TOXIC), (0, ORDINARY))]
    picked = F.broadcast(parts[0].unionByName(parts[1]))  # TOXIC + ORDINARY rows at most
    found = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(picked, "doc_id")
    found = durable(found.groupBy("doc_id", "toxic").agg(F.min("text").alias("text")))
    room = Window.partitionBy("toxic").orderBy(F.xxhash64("doc_id"), "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    sizes = found.select("doc_id", "toxic", F.sum(F.octet_length("text")).over(room).alias("upto")).filter(F.col("upto") <= BYTES)
    rows = found.join(F.broadcast(sizes.select("doc_id", "toxic")), ["doc_id", "toxic"]).collect()
    return learnt(sorted((r["doc_id"], r["toxic"], r["text"]) for r in rows), counts)


def learnt(rows: list[tuple[int, int, str]], counts: dict[int, int]) -> Model:
    """A model from (doc_id, toxic, text); counts are of all labels."""
    back = [zlib.crc32(f"back {i}".encode()) % 4 == 0 for i, _, _ in rows]
    texts = {k: [t for (_, y, t), b in zip(rows, back, strict=True) if y == k and not b] for k in (0, 1)}
    kept = [(t, y) for (_, y, t), b in zip(rows, back, strict=True) if b]
    y = np.array([k for _, k in kept], float)
    if not texts[0] or not texts[1] or not 0 < y.sum() < len(y):
        return Model()
    model = Model(*dictionaries(texts[1], texts[0]))
    share = {k: counts[k] / max(1, (y == k).sum()) for k in (0, 1)}
    model.fit(np.array([model.features(t) for t, _ in kept]), y, np.array([share[k] for k in y]))
    # the rule is calibrated on texts that the dictionaries had not seen; then the dictionaries see all
    whole = Model(*dictionaries(*([t for _, y_, t in rows if y_ == k] for k in (1, 0))))
    whole.weights = model.weights
    return whole


def scores(docs: DataFrame, model: Model) -> DataFrame:
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [model.score(t) for t in batch.column("text").to_pylist()]
            yield batch.select(["doc_id", "held_out"]).append_column("score", pa.array(found, pa.float64()))

    rows = docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out"))
    kind = dict(docs.select("doc_id").dtypes)["doc_id"]
    return rows.mapInArrow(score, f"doc_id {kind}, held_out boolean, score double").withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def without_toxic(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs that are not taken for toxic, with all their columns."""

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield batch.filter(pa.array([model.score(t) < 0.5 for t in batch.column("text").to_pylist()], pa.bool_()))

    return mapped(docs, keep)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return scores(docs, fitted(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
