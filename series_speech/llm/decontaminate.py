"""Benchmark decontamination: word-pair seeds, then local alignment.

A document holds a test item if a local alignment of both, word by word
(Smith-Waterman, linear gaps), gets the threshold's share of what a full copy
would get; replaced, dropped and added words lower the share gradually. Seeds
only spare alignments and lose none. A seed is two words of an item with at
most one word between them, looked for in the same distance or the other. From
one matched word to the next an alignment gains 2 points less one for each word
replaced, added or dropped between them, so only steps that hold a seed gain
anything: a share t of an item of L words needs seeds at t L - 1 places of it, or
more, inside as many words of the document as the alignment can span.

One pass over the corpus counts in how many documents each seed occurs. A second
looks for the rarest places of each item first: as many that some must be met
by any alignment that counts. Where they are, all its seeds are counted and the
windows that hold enough are aligned. How common a seed is decides the order of
work alone, never what is found.

Words are runs of letters and digits (and other characters above ASCII) in
lower case and compatibility form; ASCII punctuation does not count. Test items are broadcast in blocks of at
most `BLOCK_WORDS` words, one block after another, however many there are; an
item longer than that is a block of its own.

Defined cases: null and empty texts and items match nothing; items of so few
words that one matched word may be enough are looked for by each word;
repeated documents and items are each reported, also without an identifier; of several places with the same
score the first counts; empty tables give an empty result; other columns are
not read.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .hashing import mix, text_batches, word_hashes
from .shared import keep, small_batches, text_key

THRESHOLD = 0.4
#: Items of fewer words must match by this share.
SHORT_WORDS, SHORT_THRESHOLD = 8, 0.8
MATCH, MISMATCH, GAP = 2, -1, 1
BLOCK_WORDS = 2_000_000
#: Entries of the table of short hashes that most words of a document fail at once.
SIEVE = 1 << 22

_BLANK = bytes(32 if i < 128 and not chr(i).isalnum() else i for i in range(256))


def _fold(text: bytes) -> bytes:
    if not text.isascii():
        text = unicodedata.normalize("NFKC", text.decode("utf-8", "replace")).lower().encode("utf-8", "replace")
    return text.translate(_BLANK)


def _words(texts: list[bytes]) -> list[np.ndarray]:
    return word_hashes([_fold(t) for t in texts])


_FIRST, _SECOND, _ALONE = (np.uint64(pow(0xC2B2AE3D27D4EB4F, k, 1 << 64)) for k in (1, 2, 3))


def _pairs(words: np.ndarray, step: int) -> np.ndarray:
    """A hash for each two words so far apart, the same for every step."""
    return mix(words[:-step] * _FIRST + words[step:] * _SECOND)


def _share(length: int, threshold: float) -> float:
    return threshold if length >= SHORT_WORDS else SHORT_THRESHOLD


class Items:
    """A block of test items and its seeds, sorted for look-up.

    A place is a word of an item where seeds begin; places are numbered through
    all items. An entry is a seed at a place.
    """

    def __init__(self, rows: list[tuple[int, str]], threshold: float = THRESHOLD):
        self.ids = [i for i, _ in rows]
        self.words = _words([(t or "").encode("utf-8", "replace") for _, t in rows])
        length = np.array([len(w) for w in self.words], np.int64)
        share = np.array([_share(n, threshold) for n in length], np.float64)
        #: places with a seed that an alignment needs, and words it can span
        self.needed = np.ceil(share * length - 1 - 1e-9).astype(np.int64)
        self.span = np.floor(length * np.maximum(3 - 2 * share, 1) + 1e-9).astype(np.int64)
        self.alone = bool((self.needed < 1).any())
        self.base = np.concatenate([[0], np.cumsum(length)]).astype(np.int64)
        seeds, places = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for k, w in enumerate(self.words):
            for key in [mix(w * _ALONE)] if self.needed[k] < 1 else [_pairs(w, 1), _pairs(w, 2)]:
                seeds.append(key)
                places.append(self.base[k] + np.arange(len(key)))
        self.needed = np.maximum(self.needed, 1)
        seeds, places = np.concatenate(seeds), np.concatenate(places)
        order = np.argsort(seeds, kind="stable")
        self.seeds, self.entry_seed = np.unique(seeds[order], return_inverse=True)
        self.entry_seed, self.entry_place = self.entry_seed.astype(np.int32), places[order].astype(np.int32)
        self.owner = np.repeat(np.arange(len(self.words), dtype=np.int32), length)
        owner = self.owner[self.entry_place]
        self.by_owner = np.argsort(owner, kind="stable").astype(np.int32)
        self.cuts = np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=len(self.words)))]).astype(np.int64)
        size = 1 << 10
        while size < min(SIEVE, 16 * len(self.seeds)):
            size *= 2
        self.sieve = np.zeros(size, bool)
        self.sieve[self.seeds & np.uint64(size - 1)] = True
        self.order(np.zeros(len(self.seeds), np.int64))

    def order(self, counts: np.ndarray) -> None:
        """Chooses the places that are looked for first. counts: documents that hold each seed."""
        common = np.bincount(self.entry_place, weights=counts[self.entry_seed], minlength=len(self.owner))
        held = np.bincount(self.entry_place, minlength=len(self.owner)) > 0
        ranked = np.lexsort((common, ~held, self.owner))
        places = np.bincount(self.owner[held], minlength=len(self.words))
        #: of these places a match needs so many
        self.early = np.maximum(self.needed // 2, 1)
        rank = np.arange(len(ranked)) - self.base[:-1][self.owner]
        chosen = np.zeros(len(self.owner), bool)
        chosen[ranked] = rank < (places - self.needed + self.early)[self.owner]
        entry = np.flatnonzero(chosen[self.entry_place])
        self.early_place = self.entry_place[entry]
        self.early_cuts = np.searchsorted(self.entry_seed[entry], np.arange(len(self.seeds) + 1)).astype(np.int32)

    def found(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in a document that hold a seed, and which seed."""
        at, which = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        keys = [_pairs(words, 1), _pairs(words, 2)] + ([mix(words * _ALONE)] if self.alone else [])
        for key in keys if len(self.seeds) else ():
            hit = np.flatnonzero(self.sieve[key & np.uint64(len(self.sieve) - 1)])
            k = np.minimum(np.searchsorted(self.seeds, key[hit]), len(self.seeds) - 1)
            same = self.seeds[k] == key[hit]
            at.append(hit[same])
            which.append(k[same])
        return np.concatenate(at), np.concatenate(which)

    def candidates(self, words: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """(item, from, to): the windows of a document that can hold an item."""
        at, which = self.found(words)
        once = np.unique(which)
        n = self.early_cuts[once + 1] - self.early_cuts[once]
        if not n.sum():
            return
        entry = np.repeat(self.early_cuts[once] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        owners, met = np.unique(self.owner[np.unique(self.early_place[entry])], return_counts=True)
        owners = owners[met >= self.early[owners]]
        if not len(owners):
            return
        order = np.argsort(which, kind="stable")
        at, which = at[order], which[order]
        for k in owners.tolist():
            own = self.by_owner[self.cuts[k] : self.cuts[k + 1]]
            lo, hi = np.searchsorted(which, self.entry_seed[own]), np.searchsorted(which, self.entry_seed[own], "right")
            n = hi - lo
            place = at[np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())]
            of = np.repeat(self.entry_place[own], n)
            if len(place) < self.needed[k]:
                continue
            order = np.argsort(place, kind="stable")
            place, of = place[order], of[order]
            first, last = place[: len(place) - self.needed[k] + 1], place[self.needed[k] - 1 :]
            close = last - first < self.span[k]
            begin, end = np.maximum(last[close] + 1 - self.span[k], 0), np.minimum(first[close] + self.span[k], len(words))
            apart = np.flatnonzero(begin[1:] >= end[:-1]) + 1 if len(begin) else ()
            for some in np.split(np.arange(len(begin)), apart):
                if len(some):
                    a, b = int(begin[some[0]]), int(end[some[-1]])
                    i, j = np.searchsorted(place, [a, b])
                    if len(np.unique(of[i:j])) >= self.needed[k]:
                        yield k, a, b


def align(item: np.ndarray, text: np.ndarray) -> tuple[int, int, int]:
    """Best local alignment: score, first and one past the last word of text."""
    m = len(text)
    steps = GAP * np.arange(m + 1)
    row, began = np.zeros(m + 1, np.int64), np.arange(m + 1)
    best = (0, 0, 0)
    for w in item:
        diagonal = row[:-1] + np.where(text == w, MATCH, MISMATCH)
        value = np.zeros(m + 1, np.int64)
        source = np.arange(m + 1)
        up = row[1:] - GAP
        better = np.maximum(diagonal, up)
        inner = np.where(diagonal >= up, began[:-1], began[1:])
        value[1:] = np.maximum(better, 0)
        source[1:] = np.where(better > 0, inner, source[1:])
        lifted = value + steps
        top = np.maximum.accumulate(lifted)
        origin = np.maximum.accumulate(np.where(lifted == top, np.arange(m + 1), 0))
        row, began = top - steps, source[origin]
        k = int(row.argmax())
        if row[k] > best[0]:
            best = (int(row[k]), int(began[k]), k)
    return best


def _blocks(bench: DataFrame) -> list[int]:
    size = F.greatest(F.floor(F.length(F.coalesce("text", F.lit(""))) / 2), F.lit(1))
    upto = Window.orderBy("_row").rowsBetween(Window.unboundedPreceding, -1)  # numbers of test items alone
    block = F.floor(F.coalesce(F.sum("_n").over(upto), F.lit(0)) / BLOCK_WORDS)
    items = bench.groupBy("_row").agg(F.sum(size).alias("_n"))
    ends = items.withColumn("_b", block).groupBy("_b").agg(F.min("_row").alias("lo"), F.max("_row").alias("hi"))
    return [(r["lo"], r["hi"]) for r in ends.orderBy("_b").collect()]


SCHEMA = "doc_id bigint, item_id bigint, score double, first_word bigint, end_word bigint"


def contaminated(docs: DataFrame, bench: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row for each document and test item that is in it: the best score
    and the words of the document that are aligned. Rows of `bench` with one
    item_id are one item with several texts; those without are items of their own."""
    spark = docs.sparkSession
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    bench = bench.select(F.col("item_id").cast("bigint").alias("item_id"), F.col("text").cast("string").alias("text"))
    # blocks go by number; rows of one identifier have one number
    bench = bench.withColumn("_n", F.row_number().over(Window.orderBy("item_id", "text")))
    bench = keep(bench.withColumn("_row", F.dense_rank().over(Window.orderBy("item_id", F.when(F.col("item_id").isNull(), F.col("_n"))))), "test-items")
    out = None
    for lo, hi in _blocks(bench):
        rows = bench.where(F.col("_row").between(lo, hi)).orderBy("_n").collect()  # a block
        items = Items([(r["item_id"], r["text"]) for r in rows], threshold)
        raw = spark.sparkContext.broadcast(items)

        def count(batches: Iterable[pa.RecordBatch], raw=raw) -> Iterator[pa.RecordBatch]:
            own = raw.value
            total = np.zeros(len(own.seeds), np.int64)
            for _, some in text_batches(batches):
                for w in _words(some):
                    _, which = own.found(w)
                    if len(which):
                        total[np.unique(which)] += 1
            full = np.flatnonzero(total)
            yield pa.RecordBatch.from_pydict({"seed": full.astype(np.int64), "n": total[full]})

        # at most as many rows as the block has seeds
        with small_batches(spark):
            counted = texts.mapInArrow(count, "seed bigint, n bigint").groupBy("seed").agg(F.sum("n").alias("n")).collect()
        counts = np.zeros(len(items.seeds), np.int64)
        for r in counted:
            counts[r["seed"]] = r["n"]
        items.order(counts)
        ready = spark.sparkContext.broadcast(items)

        def find(batches: Iterable[pa.RecordBatch], ready=ready) -> Iterator[pa.RecordBatch]:
            own = ready.value
            for ids, some in text_batches(batches):
                found: list[tuple] = []
                for doc_id, w in zip(ids, _words(some), strict=True):
                    best: dict[object, tuple] = {}
                    for k, a, b in own.candidates(w):
                        score, first, end = align(own.words[k], w[a:b])
                        share = score / (MATCH * len(own.words[k]))
                        item = ("none", k) if own.ids[k] is None else own.ids[k]
                        if share >= _share(len(own.words[k]), threshold) and (item not in best or share > best[item][1]):
                            best[item] = (own.ids[k], share, a + first, a + end)
                    found += [(doc_id, *v) for v in best.values()]
                if found:
                    kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64())
                    names = ["doc_id", "item_id", "score", "first_word", "end_word"]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), kinds, strict=True)], names=names)

        with small_batches(spark):  # matches alone are kept
            part = keep(texts.mapInArrow(find, SCHEMA), "contaminated-block")
        out = part if out is None else out.unionByName(part)
    return out if out is not None else spark.createDataFrame([], SCHEMA)


def drop_contaminated(docs: DataFrame, bench: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs without those that hold a test item. What a row holds depends on
    its text alone, so rows go by their text's hash, whatever their doc_id."""
    key = text_key(docs["text"])
    with small_batches(docs.sparkSession):
        found = contaminated(docs.select(key.alias("doc_id"), "text"), bench, threshold)
        bad = keep(found.select(F.col("doc_id").alias("_bad")).distinct(), "contaminated")
    return docs.join(bad, key == bad["_bad"], "left_anti")
