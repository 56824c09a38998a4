"""Token identifiers in seekable Zstandard files.

A file holds one independent frame for each document, frames for the
documents' identifiers and for a small header, and last a seek table in a
skippable frame, as the public seekable format lays it down: for each frame its
compressed size, its plain size and the low 32 bits of the XXH64 of its plain
bytes, then the number of frames, a flag byte and a magic number. A reader
takes the table from the end of the file and then only the frames it was asked
for; every frame is checked against its sum.

Files are written to a folder all executors share, through Arrow's file
systems, so any scheme that Arrow opens will do. A file gets its final name
when it is complete: a task that runs again leaves no half file behind.

Defined cases: a null text is empty and has the end identifier alone; repeated
identifiers keep all their rows, ordered by text; a null identifier sorts first
and comes back as null; an empty table gives no file and an empty result;
other columns are not read. A batch is cut by bytes of text, so that a very
long text is alone in its batch.
"""

from __future__ import annotations

import collections
import functools
import io
import json
import os
import posixpath
import re
import struct
import uuid
from collections.abc import Iterable, Iterator
from itertools import chain
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import keep, new_path

#: Fixed values of the seekable format.
SKIPPABLE_MAGIC, TABLE_MAGIC, CHECKSUM_FLAG = 0x184D2A5E, 0x8F92EAB1, 0x80
LEVEL = 3
#: Encoded words that a worker remembers at most.
MEMO_WORDS = 1_000_000
NULL_ID = -(1 << 63)


class FrameWriter:
    """Writes frames one after another and the seek table at the end."""

    def __init__(self, out, level: int = LEVEL):
        import zstandard

        self._out, self._table = out, []
        self._zstd = zstandard.ZstdCompressor(level=level, write_checksum=False, write_content_size=True)

    def add(self, data: bytes) -> None:
        import xxhash

        frame = self._zstd.compress(data)
        self._out.write(frame)
        self._table.append(struct.pack("<III", len(frame), len(data), xxhash.xxh64_intdigest(data) & 0xFFFFFFFF))

    def close(self) -> None:
        body = b"".join(self._table) + struct.pack("<IBI", len(self._table), CHECKSUM_FLAG, TABLE_MAGIC)
        self._out.write(struct.pack("<II", SKIPPABLE_MAGIC, len(body)) + body)


class FrameReader:
    """Reads chosen frames of a file object that can seek."""

    def __init__(self, source, size: int):
        import zstandard

        self._in, self._zstd = source, zstandard.ZstdDecompressor()
        source.seek(size - 9)
        n, flag, magic = struct.unpack("<IBI", source.read(9))
        if magic != TABLE_MAGIC or not flag & CHECKSUM_FLAG:
            raise ValueError("no seek table with sums at the end of the file")
        source.seek(size - 9 - 12 * n)
        t = np.frombuffer(source.read(12 * n), "<u4").reshape(n, 3)
        self.plain, self.sums, self.sizes = t[:, 1], t[:, 2], t[:, 0]
        self.starts = np.concatenate([[0], np.cumsum(self.sizes, dtype=np.int64)])

    def __len__(self) -> int:
        return len(self.sizes)

    def _plain(self, frame: bytes, i: int) -> bytes:
        import xxhash

        data = self._zstd.decompress(frame, max_output_size=max(1, int(self.plain[i])))
        if len(data) != self.plain[i] or xxhash.xxh64_intdigest(data) & 0xFFFFFFFF != self.sums[i]:
            raise ValueError(f"frame {i} does not match its sum")
        return data

    def frame(self, i: int) -> bytes:
        self._in.seek(int(self.starts[i]))
        return self._plain(self._in.read(int(self.sizes[i])), i)

    def frames(self, first: int, last: int, at_once: int = 8 << 20) -> Iterator[bytes]:
        """Frames first to last - 1, read in runs of some megabytes."""
        i = first
        while i < last:
            j = max(i + 1, int(np.searchsorted(self.starts, self.starts[i] + at_once, "right")) - 1)
            j = min(j, last)
            self._in.seek(int(self.starts[i]))
            run = self._in.read(int(self.starts[j] - self.starts[i]))
            for k in range(i, j):
                a = int(self.starts[k] - self.starts[i])
                yield self._plain(run[a : a + int(self.sizes[k])], k)
            i = j


#: Fixed value: the split into words, digits and marks that texts are put together by.
WORD_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Texts of these characters alone are split and put in lower case alike in
#: Python and in the library; all others are encoded whole.
_PLAIN = re.compile("[\\x09-\\x0d\\x20-\\x7e\\xa0-\\u012f\\u0131-\\u017f]*")


#: A full stop or comma beside another mark belongs to a run of marks.
_MARKS = re.compile(r"[.,](?:(?<=[^\w\s][.,])|(?<=_[.,])|(?=[^\w\s])|(?=_))")


def splits_words(path: str) -> bool:
    """Whether the tokenizer drops case, makes one space of any white space and
    keeps letters and other marks apart, all by the steps known here; any other
    step means no."""
    with open(path, encoding="utf-8") as f:
        told = json.load(f)
    steps = [(told.get(k) or {}, inner) for k, inner in (("normalizer", "normalizers"), ("pre_tokenizer", "pretokenizers"))]
    normal, split = ([x] if x.get("type") != "Sequence" else x[inner] for x, inner in steps)
    spaces = {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}
    known = [{"type": "NFC"}, spaces, {"type": "Lowercase"}]
    marks = [x.get("type") for x in split] == ["Split", "ByteLevel"] and split[0].get("behavior") == "Removed" and bool(split[0].get("invert")) and split[0].get("pattern") == {"Regex": WORD_SPLIT}
    return normal == known and marks and split[1].get("add_prefix_space") is False and split[1].get("use_regex") is False


class WordEncoder:
    """Encodes whole texts with the library.

    Where pieces of the vocabulary never cross white space and case is dropped,
    as the tokenizer's own description tells (`splits_words`), the words of a batch that were not met before are encoded
    together, as one text, and remembered; a text is then put together from
    its words. `width` is the bytes of an identifier."""

    def __init__(self, path: str, by_words: bool | None = None):
        from tokenizers import Tokenizer

        able = splits_words(path)
        if by_words and not able:
            raise ValueError(f"{path} does not encode a text word by word")
        by_words = able if by_words is None else by_words
        self._lib, self._memo = Tokenizer.from_file(path), {}
        self._special = {t.content for t in self._lib.get_added_tokens_decoder().values()}
        self._by_words = by_words
        self.width = 2 if self._lib.get_vocab_size() <= 1 << 16 else 4

    def _bytes(self, ids: list[int]) -> bytes:
        return np.array(ids, f"<u{self.width}").tobytes()

    def _learn(self, words: list[str], memo: dict[str, bytes]) -> None:
        for a in range(0, len(words), 2_000):
            part = words[a : a + 2_000]
            ends = np.cumsum([len(w) + 1 for w in part])
            e = self._lib.encode(" ".join(part), add_special_tokens=False)
            ids = np.array(e.ids, f"<u{self.width}")
            starts = np.fromiter((s for s, _ in e.offsets), np.int64, len(ids))
            cuts = np.searchsorted(starts, ends) * self.width
            raw, at = ids.tobytes(), 0
            for w, cut in zip(part, cuts.tolist(), strict=True):
                memo[w] = raw[at:cut]
                at = cut

    def encode_many(self, texts: list[str]) -> list[bytes]:
        out: list[bytes | None] = [None] * len(texts)
        split: dict[int, list[str]] = {}
        for i, t in enumerate(texts):
            if self._by_words and _PLAIN.fullmatch(t) and not any(x in t for x in self._special):
                low = t.lower()
                if not _MARKS.search(low):  # then those marks are pieces of their own
                    low = low.replace(".", " .").replace(",", " ,")
                split[i] = low.split()
            else:
                out[i] = self._bytes(self._lib.encode(t, add_special_tokens=False).ids)
        memo = self._memo
        new = [w for w in dict.fromkeys(chain.from_iterable(split.values())) if w not in memo]
        if new:
            if len(memo) + len(new) > MEMO_WORDS:  # what is full stays; the rest is for this batch
                memo = collections.ChainMap({}, memo)
                self._learn(new, memo.maps[0])
            else:
                self._learn(new, memo)
        for i, parts in split.items():
            out[i] = b"".join(map(memo.__getitem__, parts))
        return out


@functools.lru_cache(maxsize=2)
def word_encoder(path: str, by_words: bool | None = None) -> WordEncoder:
    """One encoder for all tasks of a worker, with what it remembers."""
    return WordEncoder(path, by_words)


def _open(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri)


def _texts(batches: Iterable[pa.RecordBatch], at_once: int = 2 << 20) -> Iterator[tuple[list, list[str]]]:
    """Identifiers and texts, some megabytes at a time."""
    ids: list = []
    texts: list[str] = []
    held = 0
    for b in batches:
        for i in range(b.num_rows):
            ids.append(b.column(0)[i].as_py())
            texts.append(b.column(1)[i].as_py() or "")
            held += len(texts[-1])
            if held >= at_once:
                yield ids, texts
                ids, texts, held = [], [], 0
    if ids:
        yield ids, texts


def write_tokens(docs: DataFrame, path: str, tokenizer: str, end_id: int = 1, by_words: bool | None = None) -> DataFrame:
    """Encodes `docs` (doc_id, text) and writes files in ascending order of
    doc_id. Returns their manifest: file, part, documents, tokens, start."""

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        part = TaskContext.get().partitionId()
        rows = _texts(batches)
        first = next(rows, None)
        if first is None:
            return
        encoder = word_encoder(tokenizer, by_words)
        end = np.array([end_id], f"<u{encoder.width}").tobytes()
        fs, folder = _open(path)
        fs.create_dir(folder, recursive=True)
        name = f"part-{part:06d}.zst"
        draft = posixpath.join(folder, f".{name}.{uuid.uuid4().hex}")
        ids: list[int] = []
        total = 0
        with fs.open_output_stream(draft) as raw, io.BufferedWriter(raw, 1 << 20) as out:
            frames = FrameWriter(out)
            for some, texts in chain([first], rows):
                for encoded in encoder.encode_many(texts):
                    frames.add(bytes([encoder.width]) + encoded + end)
                    total += len(encoded) // encoder.width + 1
                ids += [NULL_ID if x is None else x for x in some]
            frames.add(np.array(ids, "<i8").tobytes())
            frames.add(json.dumps({"documents": len(ids), "tokens": total, "end_id": end_id}).encode())
            frames.close()
            out.flush()
        fs.move(draft, posixpath.join(folder, name))
        yield pa.RecordBatch.from_pydict({"file": [name], "part": [part], "documents": [len(ids)], "tokens": [total]})

    ordered = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ordered = ordered.repartitionByRange(F.col("doc_id").asc_nulls_first(), F.xxhash64("text")).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    manifest = keep(ordered.mapInArrow(write, "file string, part bigint, documents bigint, tokens bigint"), "token-files")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row for each file
    return manifest.withColumn("start", F.coalesce(F.sum("tokens").over(before), F.lit(0)))


READ_SCHEMA = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint"


def read_tokens(manifest: DataFrame, path: str) -> DataFrame:
    """Every document of the files: where it starts, how many identifiers it
    has, and the sum of those as little-endian unsigned 32-bit numbers."""

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, folder = _open(path)
        for b in batches:
            for row in b.to_pylist():
                whole = posixpath.join(folder, row["file"])
                with fs.open_input_file(whole) as f:
                    frames = FrameReader(f, f.size())
                    ids = np.frombuffer(frames.frame(len(frames) - 2), "<i8")
                    out: list[tuple[int, int]] = []
                    for data in frames.frames(0, len(ids)):
                        t = decode_frame(data)
                        out.append((len(t), crc32(t.astype("<u4").tobytes())))
                n = np.array([x for x, _ in out], np.int64)
                starts = row["start"] + np.concatenate([[0], np.cumsum(n)[:-1]])
                for a in range(0, len(ids), 10_000):
                    z = slice(a, a + 10_000)
                    yield pa.RecordBatch.from_pydict(
                        {"doc_id": pa.array(ids[z], pa.int64(), mask=ids[z] == NULL_ID), "start": starts[z].astype(np.int64), "n_tokens": n[z], "ids_crc32": np.array([c for _, c in out[z]], np.int64)}
                    )

    # one file to a task
    return manifest.select("file", "start").repartition(max(1, manifest.count()), "file").mapInArrow(read, READ_SCHEMA)


def decode_frame(data: bytes) -> np.ndarray:
    """Identifiers of a document from the plain bytes of its frame."""
    return np.frombuffer(data, f"<u{data[0]}", offset=1)


def read_documents(uri: str, wanted: set[int]) -> dict[int, np.ndarray]:
    """Identifiers of the wanted documents of one file; no other frame of a
    document is decompressed."""
    fs, p = _open(uri)
    with fs.open_input_file(p) as f:
        frames = FrameReader(f, f.size())
        ids = np.frombuffer(frames.frame(len(frames) - 2), "<i8")
        return {int(ids[i]): decode_frame(frames.frame(i)) for i in np.flatnonzero(np.isin(ids, list(wanted)))}


def store(spark: SparkSession, docs: DataFrame, tokenizer: str, end_id: int = 1) -> tuple[DataFrame, str]:
    """Writes docs to a new folder of the shared one; the manifest and the folder."""
    path = new_path(spark, "tokens")
    return write_tokens(docs, path, tokenizer, end_id), path
