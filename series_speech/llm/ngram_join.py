"""Documents that share most of their word n-grams: an exact Jaccard join with
a token-group matrix.

Two documents link when their sets of shingles have a Jaccard similarity of
`percent` or more; the result is each document's component. The steps:

1. Documents with equal sets form a class; classes are joined, not documents.
2. Each class deals out the smallest hashes of its set, a prefix under one
   order of all tokens, long enough to share several tokens with any similar
   set. Classes in which fewer tokens meet another class are done: this
   removes most of a corpus, and most that share a passage, without a count of
   tokens.
3. For the rest, tokens are counted, and a prefix under order of rarity deals
   classes into buckets. Small buckets give all their pairs. A large bucket
   gives pairs with a centre, the member with the fewest rare tokens; exact
   verification and components follow.
4. Token-group matrix, for large buckets that still hold several components:
   members are partitioned into groups of at most `GROUP` similar sets, each
   with the union of its tokens. A set outside the bucket's main component
   meets every group there; the group is opened only if the union holds
   `percent` of the set, for no member can share more. Opened groups are
   verified member by member.

Nothing is capped: a bucket of any size is met through groups, so pairs grow
with its size over GROUP and not its square. Postings travel as packed arrays,
one for each task and part of the tokens; of a token that several classes of a
task share two go on, and all are counted in the task. The members of one
bucket are held in one task, 8 bytes each.

Words, tokens and classes are 64-bit hashes (words of up to eight bytes have
one of their own, words above 32 bytes a BLAKE2). What is broadcast is at most
`FREQUENT_TOKENS` entries of 5 bytes.

Defined cases: a null or empty text has no shingles and links with nothing,
its component is itself; repeated rows are copies of each other; rows with a
null doc_id are documents too, and a component of only such rows is null;
a text shorter than a shingle counts as one; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hashing import mix, release, shingle_set, text_batches, word_hashes
from .shared import keep, small_batches, text_key

SHINGLE, PERCENT = 5, 80
GROUP = 64
SMALL_BUCKET = 8
FREQUENT_TOKENS = 1 << 20
#: Postings that a task gathers before it passes them on, and in a part.
FLUSH, PART = 1_000_000, 1_000_000
#: Parts in which the members of one component look up their root.
SALTS = 8
#: Rows of identifiers that may be broadcast (16 bytes each).
BROADCAST_ROWS = 1_000_000


def least_overlap(n, percent: int = PERCENT):
    """Tokens that a set of n must share with any set it links with."""
    return -(-n * percent // 100)


def prefix_length(n, percent: int = PERCENT):
    return n - least_overlap(n, percent) + 1


def several(n, percent: int = PERCENT):
    """Tokens that the longer prefixes of two similar sets share at least."""
    return np.maximum(1, prefix_length(n, percent) // 2)


def long_prefix(n, percent: int = PERCENT):
    """With `several` - 1 tokens more, similar sets share so many and not one:
    the k-th common token has all later ones behind it in either set."""
    return prefix_length(n, percent) + several(n, percent) - 1


def _class_of(tokens: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(tokens.tobytes(), digest_size=8).digest(), "little", signed=True)


def _sets(batches: Iterable[pa.RecordBatch], n: int) -> Iterator[tuple[list, list[np.ndarray]]]:
    for ids, texts in text_batches(batches):
        yield ids, [shingle_set(w, n) for w in word_hashes(texts)]


def document_classes(docs: DataFrame, n: int = SHINGLE) -> DataFrame:
    """(doc_id, n_shingles, class) for each row; class is null for empty sets."""
    return _texts(docs).mapInArrow(_classes(pa.int64(), n), "doc_id bigint, n_shingles bigint, class bigint")


def _row_classes(docs: DataFrame, n: int) -> DataFrame:
    """(doc_id, key, n_shingles, class); the key tells rows of one doc_id by their texts."""
    texts = _texts(docs).select(F.struct("doc_id", text_key(F.col("text")).alias("key")).alias("doc_id"), "text")
    kind = pa.struct([("doc_id", pa.int64()), ("key", pa.int64())])
    out = texts.mapInArrow(_classes(kind, n), "doc_id struct<doc_id:bigint,key:bigint>, n_shingles bigint, class bigint")
    return out.select("doc_id.doc_id", "doc_id.key", "n_shingles", "class")


def _classes(kind: pa.DataType, n: int):

    def run(batches):
        for ids, sets in _sets(batches, n):
            yield pa.RecordBatch.from_pydict({
                "doc_id": pa.array(ids, kind), "n_shingles": pa.array([len(s) for s in sets], pa.int64()),
                "class": pa.array([_class_of(s) if len(s) else None for s in sets], pa.int64()),
            })

    return run


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))


# Packed postings


class _Packer:
    """Gathers columns of numbers and hands them out by part of the token."""

    def __init__(self, parts: int, kinds: tuple[str, ...], first: int = 0):
        """first: the number of the first part."""
        self._parts, self._kinds, self._first = parts, kinds, first
        self._held: list[tuple[np.ndarray, ...]] = []
        self._n = 0

    def add(self, *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
        self._held.append(columns)
        self._n += len(columns[0])
        if self._n >= FLUSH:
            yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if not self._n:
            return
        columns = [np.concatenate(c) for c in zip(*self._held, strict=True)]
        part = (columns[0] % np.uint64(self._parts)).astype(np.int64)
        order = np.argsort(part, kind="stable")
        cuts = np.searchsorted(part[order], np.arange(self._parts + 1))
        full = [p for p in range(self._parts) if cuts[p] < cuts[p + 1]]
        out = {"part": pa.array([self._first + p for p in full], pa.int64())}
        for name, (c, kind) in enumerate(zip(columns, self._kinds, strict=True)):
            c = c[order].astype(kind)
            out[f"c{name}"] = pa.array([c[cuts[p] : cuts[p + 1]].tobytes() for p in full], pa.binary())
        self._held, self._n = [], 0
        yield pa.RecordBatch.from_pydict(out)


def _packed_schema(kinds: tuple[str, ...]) -> str:
    return "part bigint, " + ", ".join(f"c{i} binary" for i in range(len(kinds)))


def _unpack(batches: Iterable[pa.RecordBatch], kinds: tuple[str, ...]) -> Iterator[tuple[int, list[np.ndarray]]]:
    """All columns of a part at a time, from rows in order of the part."""
    part, held = None, []
    for b in batches:
        for i in range(b.num_rows):
            p = b.column(0)[i].as_py()
            if p != part and held:
                yield part, [np.concatenate(c) for c in zip(*held, strict=True)]
                held = []
            part = p
            held.append([np.frombuffer(b.column(1 + k)[i].as_py(), kind) for k, kind in enumerate(kinds)])
    if held:
        yield part, [np.concatenate(c) for c in zip(*held, strict=True)]


def _by_part(packed: DataFrame, parts: int) -> DataFrame:
    return packed.repartition(parts, "part").sortWithinPartitions("part")


def _runs(t: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order of distinct (token, class) entries, and the bounds of each token's
    run that holds several classes."""
    order = np.lexsort((c, t))
    t, c = t[order], c[order]
    new = np.ones(len(t), bool)
    new[1:] = (t[1:] != t[:-1]) | (c[1:] != c[:-1])
    order, t = order[new], t[new]
    starts = np.flatnonzero(np.concatenate([[True], t[1:] != t[:-1]])) if len(t) else np.zeros(0, np.int64)
    ends = np.concatenate([starts[1:], [len(t)]]).astype(np.int64) if len(t) else starts
    several = ends - starts > 1
    return order, starts[several], ends[several]


def _within(starts: np.ndarray, ends: np.ndarray, size: int) -> np.ndarray:
    mark = np.zeros(size + 1, np.int64)
    np.add.at(mark, starts, 1)
    np.add.at(mark, ends, -1)
    return np.cumsum(mark[:-1]) > 0


# The steps


def meeting_classes(docs: DataFrame, parts: int, n: int, percent: int) -> DataFrame:
    """(class): those in whose long prefix enough tokens meet another class.
    A partner of least size asks for the fewest."""
    kinds = counts = ("<u8", "<i8", "<u4")

    def settle(t: np.ndarray, c: np.ndarray, k: np.ndarray):
        """Of tokens that several classes of one task share, two postings go on,
        with nothing needed, and all their classes are counted here: however
        frequent a token is, a task passes on two of it."""
        order, starts, ends = _runs(t, c)
        t, c, k = t[order], c[order], k[order]
        shared = _within(starts, ends, len(t))
        place = np.arange(len(t)) - np.repeat(starts, ends - starts)[np.cumsum(shared) - 1] if shared.any() else np.zeros(len(t), np.int64)
        on = ~shared | (place < 2)
        return (t[on], c[on], np.where(shared, 0, k)[on]), (c[shared], k[shared])

    def tally(packer: _Packer, c: np.ndarray, k: np.ndarray):
        found, at, times = np.unique(c, return_index=True, return_counts=True)
        return packer.add(found.view(np.uint64), times.astype(np.int64), k[at])

    def deal(batches):
        packer, met, seen, held, size = _Packer(parts, kinds), _Packer(parts, counts, parts), set(), [], 0

        def give():
            if held:
                posted, shared = settle(*(np.concatenate(x) for x in zip(*held, strict=True)))
                held.clear()
                yield from packer.add(*posted)
                if len(shared[0]):
                    yield from tally(met, *shared)

        for _, sets in _sets(batches, n):
            for s in sets:
                if len(s) and (c := _class_of(s)) not in seen:
                    seen.add(c)
                    tokens = s[: int(long_prefix(len(s), percent))]
                    held.append((tokens, np.full(len(tokens), c, np.int64), np.full(len(tokens), several(least_overlap(len(s), percent), percent), np.uint32)))
                    size += len(tokens)
                    if size >= FLUSH:
                        yield from give()
                        size = 0
        yield from give()
        yield from packer.flush()
        yield from met.flush()
        release()

    def meet(batches):
        packer = _Packer(parts, counts)
        for part, (t, c, k) in _unpack(batches, kinds):
            if part >= parts:  # counted where they were dealt
                yield from packer.add(t, c, k)
                continue
            order, starts, ends = _runs(t, c)
            order = order[_within(starts, ends, len(order))]
            order = order[k[order] > 0]
            if len(order):
                yield from tally(packer, c[order], k[order])
        yield from packer.flush()
        release()

    def total(batches):
        for _, (c, n, k) in _unpack(batches, counts):
            found, at, inverse = np.unique(c, return_index=True, return_inverse=True)
            enough = found[np.bincount(inverse, n, len(found)) >= k[at]].view(np.int64)
            for i in range(0, len(enough), 100_000):
                yield pa.RecordBatch.from_pydict({"class": enough[i : i + 100_000]})
        release()

    packed = _texts(docs).mapInArrow(deal, _packed_schema(kinds))
    met = _by_part(packed, 2 * parts).mapInArrow(meet, _packed_schema(counts))
    return _by_part(met, parts).mapInArrow(total, "class bigint")


def _small(df: DataFrame) -> DataFrame:
    """df, to be broadcast if it has been counted and is within the bound."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def class_tokens(docs: DataFrame, classes: DataFrame, wanted: DataFrame, n: int) -> DataFrame:
    """(class, n, tokens) of the wanted classes, from one document of each."""
    first = classes.join(wanted, "class").groupBy("class").agg(F.min("doc_id").alias("_first"))
    first = keep(first, "ngram-first")
    texts = _texts(docs)
    first = _small(first)
    chosen = texts.join(first, texts["doc_id"].eqNullSafe(first["_first"])).select("doc_id", "text", "class")

    def run(batches):
        for b in batches:
            own = b.column(2).to_pylist()
            at = 0
            for ids, sets in _sets([b], n):
                part = [(c, s) for c, s in zip(own[at : at + len(ids)], sets, strict=True) if len(s) and _class_of(s) == c]
                at += len(ids)
                if part:
                    yield pa.RecordBatch.from_pydict({
                        "class": pa.array([c for c, _ in part], pa.int64()), "n": pa.array([len(s) for _, s in part], pa.int64()),
                        "tokens": pa.array([s.tobytes() for _, s in part], pa.binary()),
                    })

    out = chosen.mapInArrow(run, "class bigint, n bigint, tokens binary")
    repeated = classes.groupBy("doc_id").count().where("count > 1").limit(1).count()
    return out.dropDuplicates(["class"]) if repeated else out


def _grade(df: np.ndarray) -> np.ndarray:
    """Quarter powers of two of a count."""
    return np.floor(4 * np.log2(df)).astype(np.uint8)


def frequent_tokens(tokens: DataFrame, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """Upper halves of the most frequent tokens, sorted, and how frequent they
    are. The least grade taken is the one at which they are within the bound."""
    kinds = ("<u4",)

    def deal(batches):
        packer = _Packer(parts, kinds)
        for b in batches:
            for x in b.column(0):
                yield from packer.add(np.frombuffer(x.as_py(), "<u8") >> np.uint64(32))
        yield from packer.flush()
        release()

    def count(batches):
        for part, (t,) in _unpack(batches, kinds):
            u, df = np.unique(t, return_counts=True)
            u, df = u[df > 2], df[df > 2]
            yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int64()), "t": pa.array([u.tobytes()], pa.binary()), "g": pa.array([_grade(df).tobytes()], pa.binary())})
        release()

    def tally(batches):
        for b in batches:
            for g in b.column(0):
                value, n = np.unique(np.frombuffer(g.as_py(), np.uint8), return_counts=True)
                yield pa.RecordBatch.from_pydict({"grade": value.astype(np.int64), "n": n.astype(np.int64)})

    packed = tokens.select("tokens").mapInArrow(deal, _packed_schema(kinds))
    counted = keep(_by_part(packed, parts).mapInArrow(count, "part bigint, t binary, g binary"), "ngram-counts")
    grades = sorted(counted.select("g").mapInArrow(tally, "grade bigint, n bigint").groupBy("grade").agg(F.sum("n").alias("n")).collect(), reverse=True)  # at most 256 rows
    least, held = 256, 0
    for r in grades:
        held += r["n"]
        if held > FREQUENT_TOKENS:
            break
        least = r["grade"]

    def pick(batches):
        for b in batches:
            for t, g in zip(b.column(0), b.column(1), strict=True):
                t, g = np.frombuffer(t.as_py(), "<u4"), np.frombuffer(g.as_py(), np.uint8)
                yield pa.RecordBatch.from_pydict({"t": pa.array([t[g >= least].tobytes()], pa.binary()), "g": pa.array([g[g >= least].tobytes()], pa.binary())})

    rows = counted.select("t", "g").mapInArrow(pick, "t binary, g binary").collect()  # FREQUENT_TOKENS entries at most
    t = np.concatenate([np.frombuffer(r["t"], "<u4") for r in rows] or [np.zeros(0, "<u4")])
    g = np.concatenate([np.frombuffer(r["g"], np.uint8) for r in rows] or [np.zeros(0, np.uint8)])
    order = np.lexsort((g, t))
    return t[order], g[order]


_POSTING = ("<u8", "<i8", "<u4", "<u4")


def candidate_buckets(tokens: DataFrame, frequent, parts: int, percent: int) -> DataFrame:
    """(a, b, bucket): pairs of classes to verify, and each member b of a large bucket a."""

    def deal(batches):
        often, grade = frequent.value
        packer = _Packer(parts, _POSTING)
        for b in batches:
            for c, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                t = np.frombuffer(x.as_py(), "<u8")
                upper = (t >> np.uint64(32)).astype("<u4")
                rank = np.zeros(len(t), np.uint8)
                if len(often):
                    at = np.minimum(np.searchsorted(often, upper, "right") - 1, len(often) - 1)
                    hit = (at >= 0) & (often[at] == upper)
                    rank[hit] = grade[at[hit]]
                rare = int((rank == 0).sum())
                p = prefix_length(len(t), percent)
                chosen = t[np.argsort(rank, kind="stable")[:p]]
                yield from packer.add(chosen, np.full(p, c, np.int64), np.full(p, len(t), np.uint32), np.full(p, rare, np.uint32))
        yield from packer.flush()
        release()

    def meet(batches):
        for _, (t, c, n, rare) in _unpack(batches, _POSTING):
            order, starts, ends = _runs(t, c)
            c, n, rare = c[order], n[order].astype(np.int64), rare[order]
            a, b, members = _bucket_pairs(c, n, rare, starts, ends, percent)
            for i in range(0, len(a), 100_000):
                m = len(a[i : i + 100_000])
                yield pa.RecordBatch.from_pydict({"a": a[i : i + m], "b": b[i : i + m], "bucket": np.zeros(m, bool)})
            for m in members:
                key = int.from_bytes(hashlib.blake2b(m, digest_size=8).digest(), "little", signed=True)
                v = np.frombuffer(m, "<i8")
                for i in range(0, len(v), 100_000):
                    k = len(v[i : i + 100_000])
                    yield pa.RecordBatch.from_pydict({"a": np.full(k, key), "b": v[i : i + 100_000], "bucket": np.ones(k, bool)})

    packed = tokens.select("class", "tokens").mapInArrow(deal, _packed_schema(_POSTING))
    return _by_part(packed, parts).mapInArrow(meet, "a bigint, b bigint, bucket boolean")


def _bucket_pairs(c, n, rare, starts, ends, percent):
    """Distinct pairs of one part, and the distinct members of large buckets."""
    first, second = [], []
    sizes = ends - starts
    for m in range(2, SMALL_BUCKET + 1):
        s = starts[sizes == m]
        for i in range(m):
            for j in range(i + 1, m):
                x, y = s + i, s + j
                fits = np.minimum(n[x], n[y]) * 100 >= np.maximum(n[x], n[y]) * percent
                first.append(c[x[fits]])
                second.append(c[y[fits]])
    large: dict[bytes, tuple[int, int]] = {}
    for s, e in zip(starts[sizes > SMALL_BUCKET].tolist(), ends[sizes > SMALL_BUCKET].tolist(), strict=True):
        large.setdefault(c[s:e].tobytes(), (s, e))
    for s, e in large.values():
        left = np.argsort(-n[s:e], kind="stable") + s
        while len(left):
            near = left[n[left] * 100 >= n[left[0]] * percent]
            centre = near[np.lexsort((c[near], rare[near] / n[near]))[0]]
            others = left[(left != centre) & (np.minimum(n[left], n[centre]) * 100 >= np.maximum(n[left], n[centre]) * percent)]
            first.append(np.full(len(others), c[centre]))
            second.append(c[others])
            left = left[len(near) :]
    if not first:
        none = np.zeros(0, np.int64)
        return none, none, []
    a, b = np.concatenate(first), np.concatenate(second)
    pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], 1), axis=0) if len(a) else np.zeros((0, 2), np.int64)
    return pairs[:, 0], pairs[:, 1], list(large)


def _similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    at = np.searchsorted(y, x)
    shared = int((y[np.minimum(at, len(y) - 1)] == x).sum())
    return shared * 100 >= percent * (len(x) + len(y) - shared)


def verify_pairs(pairs: DataFrame, tokens: DataFrame, percent: int) -> DataFrame:
    """(a, b): the pairs whose sets are similar."""

    def run(batches):
        for b in batches:
            keep_ = [_similar(np.frombuffer(x.as_py(), "<u8"), np.frombuffer(y.as_py(), "<u8"), percent) for x, y in zip(b.column(2), b.column(3), strict=True)]
            yield b.select(["a", "b"]).filter(pa.array(keep_, pa.bool_()))
        release()

    ends = keep(pairs.select("a").union(pairs.select("b")).distinct().withColumnRenamed("a", "_end"), "ngram-ends")
    paired = keep(tokens.join(_small(ends), F.col("class") == F.col("_end"), "left_semi"), "ngram-paired")
    left = paired.select(F.col("class").alias("a"), F.col("tokens").alias("x"))
    right = paired.select(F.col("class").alias("b"), F.col("tokens").alias("y"))
    both = pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y")
    return both.mapInArrow(run, "a bigint, b bigint")


def components(links: DataFrame) -> DataFrame:
    """(v, l): for each end of a link the smallest end in its component.

    Labels pass along links and then along labels, which shortens paths by
    half; every step is a table, so a lost executor costs a task."""
    links = links.select("a", "b")
    edges = keep(links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "component-edges")
    labels = edges.groupBy(F.col("a").alias("v")).agg(F.least(F.col("a"), F.min("b")).alias("l"))
    labels = keep(labels, "component-labels")
    while True:
        near = edges.join(labels, edges["a"] == labels["v"]).groupBy(F.col("b").alias("v")).agg(F.min("l").alias("m"))
        passed = keep(labels.join(near, "v").select("v", F.col("l").alias("old"), F.least("l", "m").alias("l")), "component-passed")
        roots = passed.select(F.col("l").alias("v")).distinct().join(passed.select("v", F.col("l").alias("_l")), "v")
        roots = roots.select(F.col("v").alias("_root"), "_l", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_s"))
        salted = passed.withColumn("_salt", F.pmod(F.xxhash64("v"), F.lit(SALTS)).cast("int"))
        both = salted.join(roots, (salted["l"] == roots["_root"]) & (salted["_salt"] == roots["_s"]))
        jumped = keep(both.select("v", "old", F.col("_l").alias("l")), "component-jumped")
        changed = jumped.where(F.col("old") != F.col("l")).limit(1).count()
        labels = jumped.select("v", "l")
        if not changed:
            return labels


def group_matrix(member: DataFrame, labels: DataFrame, tokens: DataFrame, percent: int) -> DataFrame | None:
    """(a, b): links between components that meet in a large bucket."""
    sizes = tokens.select(F.col("class").alias("v"), "n")
    own = keep(member.join(labels, "v", "left").join(sizes, "v").select("bucket", "v", "n", F.coalesce("l", "v").alias("l")), "ngram-members")
    shares = own.groupBy("bucket", "l").count()
    main = shares.groupBy("bucket").agg(F.max_by("l", F.struct("count", "l")).alias("main"), F.count(F.lit(1)).alias("_k")).where("_k > 1")
    own = keep(own.join(main.drop("_k"), "bucket"), "ngram-mixed")
    if own.limit(1).count() == 0:
        return None
    # groups: the members of a home bucket by size, at most GROUP of them
    home = own.groupBy("v").agg(F.min("bucket").alias("home"), F.first("n").alias("n"))
    placed = home.repartitionByRange("home", "n", "v").sortWithinPartitions("home", "n", "v").withColumn("_at", F.monotonically_increasing_id())
    groups = keep(placed.select("v", "n", F.xxhash64("home", F.floor(F.col("_at") / GROUP)).alias("g")), "ngram-groups")
    span = groups.groupBy("g").agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
    listed = own.select("bucket", "v").join(groups.select("v", "g"), "v").select("bucket", "g").distinct().join(span, "g")
    listed = listed.groupBy("bucket").agg(F.collect_list(F.struct("g", "lo", "hi")).alias("gs"))
    asking = own.where(F.col("l") != F.col("main")).select("bucket", "v", "n").join(listed, "bucket")
    fits = F.filter("gs", lambda g: (g["hi"] * 100 >= F.col("n") * percent) & (g["lo"] * percent <= F.col("n") * 100))
    met = asking.groupBy("v").agg(F.array_distinct(F.flatten(F.collect_set(F.transform(fits, lambda g: g["g"])))).alias("gs"))
    met = keep(met.select("v", F.explode("gs").alias("g")), "ngram-met")
    # a group with many askers is copied, so that no task gets them all
    spread = met.groupBy("g").agg(F.ceil(F.count(F.lit(1)) / 1000).alias("copies"))
    asks = met.join(spread, "g").join(tokens.select(F.col("class").alias("v"), "tokens"), "v").select("g", F.pmod(F.xxhash64("v"), F.col("copies")).alias("s"), "v", "tokens")
    copy = F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("copies") - 1))
    held = groups.join(spread, "g").join(tokens.select(F.col("class").alias("v"), F.col("tokens").alias("y")), "v").select(F.col("g").alias("h"), copy.alias("r"), F.col("v").alias("w"), "y")

    def open_groups(asks: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
        sets = [np.frombuffer(t, "<u8") for t in held["y"]]
        ids = held["w"].to_numpy()
        union = np.unique(np.concatenate(sets)) if sets else np.zeros(0, np.uint64)
        a, b = [], []
        for v, t in zip(asks["v"], asks["tokens"], strict=True):
            x = np.frombuffer(t, "<u8")
            at = np.minimum(np.searchsorted(union, x), max(len(union) - 1, 0))
            if len(union) == 0 or (union[at] == x).sum() * 100 < percent * len(x):
                continue
            for w, y in zip(ids, sets, strict=True):
                if w != v and min(len(x), len(y)) * 100 >= percent * max(len(x), len(y)) and _similar(x, y, percent):
                    a.append(v)
                    b.append(w)
        return pd.DataFrame({"a": np.array(a, np.int64), "b": np.array(b, np.int64)})

    return asks.groupBy("g", "s").cogroup(held.groupBy("h", "r")).applyInPandas(open_groups, "a bigint, b bigint")


def similarity_components(docs: DataFrame, n: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id) for each row of docs."""
    with small_batches(docs.sparkSession):
        out = _components(docs, keep(document_classes(docs, n), "ngram-classes"), F.col("doc_id"), n, percent)
        component = F.when(F.col("class").isNull(), F.col("doc_id")).otherwise(F.col("component_id"))
        return out.select("doc_id", "n_shingles", component.alias("component_id"))


def _components(docs: DataFrame, classes: DataFrame, rank: Column, n: int, percent: int) -> DataFrame:
    """classes with the least rank in each row's component as component_id."""
    spark = docs.sparkSession
    length = F.col("n_shingles")
    prefix = 1.5 * (length - F.ceil(length * percent / 100) + 1)
    total = classes.agg(F.sum(F.when(length > 0, prefix)).alias("p")).first()["p"] or 0
    links = None
    if total:
        parts = max(4, int(total // PART) + 1)
        wanted = keep(meeting_classes(docs, parts, n, percent), "ngram-meeting")
        tokens = keep(class_tokens(docs, classes, wanted, n), "ngram-tokens")
        left = tokens.agg(F.sum("n").alias("n")).first()["n"] or 0
        parts = max(4, int(left // PART) + 1)
        frequent = spark.sparkContext.broadcast(frequent_tokens(tokens, parts))
        found = keep(candidate_buckets(tokens, frequent, parts, percent), "ngram-candidates")
        pairs = found.where("not bucket").select("a", "b").distinct()
        links = keep(verify_pairs(pairs, tokens, percent), "ngram-links")
        labels = components(links)
        more = group_matrix(found.where("bucket").select(F.col("a").alias("bucket"), F.col("b").alias("v")).distinct(), labels, tokens, percent)
        if more is not None:
            more = keep(more, "ngram-more")
            if more.limit(1).count():
                labels = components(links.union(more))
    smallest = classes.where(F.col("class").isNotNull()).groupBy("class").agg(F.min(rank).alias("least"))
    if links is not None:
        joined = smallest.join(labels.withColumnRenamed("v", "class"), "class", "left").select("class", "least", F.coalesce("l", "class").alias("l"))
        joined = keep(joined, "ngram-least")
        of = joined.groupBy("l").agg(F.min("least").alias("component_id"))
        smallest = joined.join(of, "l").select("class", "component_id")
    else:
        smallest = smallest.withColumnRenamed("least", "component_id")
    smallest = keep(smallest, "ngram-components").withColumnRenamed("class", "_class")
    return classes.join(smallest, classes["class"] == smallest["_class"], "left").drop("_class")


def keep_first(docs: DataFrame, n: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """One row of docs for each component: that of the smallest doc_id, null
    last, and of several texts of one doc_id that of the smallest hash. Of
    repeated rows with one identifier and text one stays."""
    rank = F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id"), F.col("key"))
    with small_batches(docs.sparkSession):
        classes = keep(_row_classes(docs, n), "ngram-classes")
        found = keep(_components(docs, classes, rank, n, percent), "ngram-result")
    gone = found.where(F.col("component_id").isNotNull() & ~rank.eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_gone"), F.col("key").alias("_key")).distinct()
    same = docs["doc_id"].cast("bigint").eqNullSafe(F.col("_gone")) & (text_key(docs["text"]) == F.col("_key"))
    out = docs.join(_small(keep(gone, "ngram-gone")), same, "left_anti")
    if found.groupBy(F.xxhash64("doc_id", "key")).count().where("count > 1").limit(1).count():
        out = out.dropDuplicates(["doc_id", "text"])
    return out


__all__ = ["keep_first", "mix", "similarity_components"]
