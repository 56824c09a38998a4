"""A quality classifier that compresses.

Two Zstandard dictionaries are trained, one on good and one on bad labelled
text. A text is cut into pieces of a few dozen words, short enough that the
dictionary and not the piece itself sets the size; each piece is compressed
with either dictionary, and the difference of the summed sizes, over their
mean, says which text it is more like. A logistic curve fitted on other
labelled texts turns the difference into a score from 0 to 1.

Bounds (parameters of `fit`): at most `max_rows` labelled texts of each class,
chosen by a hash of the identifier; of a long text, pieces spread evenly from
its start to its end, `max_chars` characters in all, go into a dictionary. The
curve is fitted on whole texts, and all that is scored is whole texts.

Defined cases: null and empty texts have a difference of 0 and the score of the
curve there; texts, ties and repeated rows are scored each by itself; of rows
that share a labelled identifier, the smallest counts in fitting; labels that
are null are not used; a class without labelled texts makes the score the
share of the other class; an empty table gives an empty result; other columns
are not read.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PIECE_BYTES = 256
DICTIONARY_BYTES = 32 << 10
LEVEL = 3


@dataclass(frozen=True)
class Model:
    good: bytes
    bad: bytes
    slope: float
    offset: float

    def score(self, difference: np.ndarray) -> np.ndarray:
        z = np.clip(self.slope * difference + self.offset, -700, 700)
        return 1.0 / (1.0 + np.exp(-z))


class Sizer:
    """Normalised difference of the sizes with two dictionaries."""

    def __init__(self, good: bytes, bad: bytes):
        import zstandard

        def packer(raw: bytes):
            kind = zstandard.DICT_TYPE_AUTO
            d = zstandard.ZstdCompressionDict(raw, dict_type=kind)
            d.precompute_compress(level=LEVEL)
            return zstandard.ZstdCompressor(dict_data=d, write_content_size=False, write_dict_id=False)

        self._good, self._bad = packer(good), packer(bad)

    def difference(self, text: str) -> float:
        data = text.encode("utf-8", "replace")
        a = b = 0
        for i in range(0, len(data), PIECE_BYTES):
            piece = data[i : i + PIECE_BYTES]
            a += len(self._good.compress(piece))
            b += len(self._bad.compress(piece))
        return 2.0 * (b - a) / (a + b) if a + b else 0.0


def _dictionary(texts: list[str], size: int) -> bytes:
    """A trained dictionary, with tables of symbol costs; the plain text where
    there is too little to train on."""
    import zstandard

    pieces = []
    for t in texts:
        data = t.encode("utf-8", "replace")
        pieces += [data[i : i + PIECE_BYTES] for i in range(0, len(data), PIECE_BYTES)]
    try:
        return zstandard.train_dictionary(size, pieces, level=LEVEL).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"\n".join(pieces)[-size:].ljust(8, b"\n")


def _logistic(x: np.ndarray, y: np.ndarray, rounds: int = 60) -> tuple[float, float]:
    """Slope and offset by Newton steps, with a slight pull of the slope to 0."""
    scale = float(np.std(x)) or 1.0
    z, w = x / scale, np.zeros(2)
    for _ in range(rounds):
        p = 1.0 / (1.0 + np.exp(-np.clip(w[0] * z + w[1], -30, 30)))
        g = np.array([np.sum((p - y) * z) + 1e-2 * w[0], np.sum(p - y)])
        v = p * (1 - p) + 1e-9
        h = np.array([[np.sum(v * z * z) + 1e-2, np.sum(v * z)], [np.sum(v * z), np.sum(v)]])
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return float(w[0] / scale), float(w[1])


def _spread(text: Column, max_chars: int) -> Column:
    """The text; of a longer one than `max_chars`, pieces at equal distances,
    the first at its start and the last at its end."""
    count = max(max_chars // PIECE_BYTES, 2)
    last = F.length(text) - PIECE_BYTES
    piece = lambda i: F.substring(text, F.floor(last * i / (count - 1)).cast("int") + 1, F.lit(PIECE_BYTES))
    some = F.transform(F.sequence(F.lit(0), F.lit(count - 1)), piece)
    return F.when(F.length(text) <= max_chars, text).otherwise(F.array_join(some, "\n"))


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 2000, max_chars: int = 4096) -> Model:
    """Fits on docs (doc_id, text) and labels (doc_id, label 0 or 1). Two
    thirds of the chosen texts of each class make its dictionary, the others the
    curve, whose offset is set for the classes' shares of all labels. Rows are
    chosen among the labels, so that only chosen texts leave the scan."""
    known = labels.where(F.col("label").isin(0, 1)).select("doc_id", "label")
    share = {r["label"]: r["count"] for r in known.groupBy("label").count().collect()}  # two rows
    order = [F.xxhash64(F.col("doc_id")), F.col("doc_id")]
    chosen = known.where(F.col("label") == 0).orderBy(*order).limit(max_rows).union(known.where(F.col("label") == 1).orderBy(*order).limit(max_rows))
    # 2 * max_rows rows are broadcast, and as many pieces of texts or differences come back
    text = F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")
    rows = docs.select("doc_id", text).join(F.broadcast(chosen.distinct()), "doc_id").where("text <> ''")
    for_curve = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("curve")), F.lit(3)) == 1
    pieces = rows.where(~for_curve).select("doc_id", "label", _spread(F.col("text"), max_chars).alias("text"))
    pieces = pieces.groupBy("doc_id", "label").agg(F.min("text").alias("text")).collect()
    pieces = sorted(pieces, key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"]))
    good, bad = (_dictionary([r["text"] for r in pieces if r["label"] == y], DICTIONARY_BYTES) for y in (1, 0))
    n1, n0 = share.get(1, 0), share.get(0, 0)
    whole = rows.where(for_curve).select("doc_id", "label", "text")
    sizes = _differences(whole, Model(good, bad, 0.0, 0.0), "doc_id bigint, label int")
    sizes = sorted(sizes.groupBy("doc_id", "label").agg(F.min("difference").alias("difference")).collect())
    x, y = np.array([r["difference"] for r in sizes]), np.array([float(r["label"]) for r in sizes])
    m1, m0 = int((y == 1).sum()), int((y == 0).sum())
    if not (m1 and m0):
        p = (n1 + 1) / (n0 + n1 + 2)
        return Model(good, bad, 0.0, math.log(p / (1 - p)))
    slope, offset = _logistic(x, y)
    return Model(good, bad, slope, offset + math.log(n1 / n0) - math.log(m1 / m0))


def _differences(rows: DataFrame, model: Model, keys: str) -> DataFrame:
    """(keys, difference, score) for rows of (keys, text), over whole texts."""
    plain = (model.good, model.bad, model.slope, model.offset)
    names = [k.split()[0] for k in keys.split(",")]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = Model(*plain)
        sizer = Sizer(m.good, m.bad)
        for b in batches:
            d = np.array([sizer.difference(t.as_py() or "") for t in b.column("text")], np.float64)
            yield pa.RecordBatch.from_pydict({k: b.column(k) for k in names} | {"difference": d, "score": m.score(d)})

    typed = [F.col(k.split()[0]).cast(k.split()[1]) for k in keys.split(",")]
    return rows.select(*typed, F.col("text").cast("string").alias("text")).mapInArrow(run, f"{keys}, difference double, score double")


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, difference, score) for each row of docs, over its whole text."""
    return _differences(docs.select("doc_id", "text"), model, "doc_id bigint")


def held_out(doc_id: Column) -> Column:
    """Whether a row is kept from fitting: crc32 of the identifier's digits mod 3 is 1."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))
