"""Line deduplication by an exact set-similarity join (DataFrame functions only).

A line's tokens are its shingles of five words in lower case, of a shorter line
the whole; two lines match when the Jaccard similarity of their sets is
`percent` or more. A line goes if any earlier line, by document and place,
matches it. Lines without words always stay.

1. One pass over the texts gives each line's class, a 128-bit hash of its words,
   and deals out a prefix of its set under one order of all tokens: by a hash of
   their first two words. The prefix is long enough to share several tokens with
   any match. Only classes in which that many tokens meet another class can
   match; most of a corpus ends here. Later lines of a class go.
2. The sets of those left are made whole, once for each class. Their tokens are
   counted and ordered by rarity. Classes that share a token of their prefixes
   are candidates if their lengths allow the similarity and the tokens before
   and after the shared one could suffice (length and positional filter); tokens
   of one class alone are left out of both counts, as no other class has them.
3. Candidates are verified on whole sets. Where many classes share a token, all
   are first held against the earliest; only those that match nothing so far
   meet the rest, so a group of copies needs no square of pairs.

Frequent tokens: a sample shows those with a share of all dealt tokens above
1 in `HOT_SHARE`, of which there can be no more than `HOT_SHARE`. They count as
met without being brought together, which only weakens the filter of step 1,
and are counted in parts in step 2. The sample changes the plan, not the rows.

Defined cases: a null text has no lines and stays null; an empty text has one
line without words and stays; rows with a null doc_id come first; repeated
rows with equal doc_id are told apart by nothing, so their equal lines at equal
places count as one occurrence, and both rows lose the same lines; ties cannot
occur otherwise; an empty table gives an empty result; other columns are
carried by `drop_lines` and not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import keep

SHINGLE, PERCENT = 5, 80
#: Classes under one token up to which all pairs are candidates at once.
SMALL_TOKEN = 16
#: Rows of a few numbers that may be broadcast.
BROADCAST_ROWS = 300_000
#: Part of the documents that shows frequent tokens, the least share and the least rows in it.
HOT_SAMPLE, HOT_SHARE, HOT_LEAST = 0.002, 20_000, 20


def _held(df: DataFrame, name: str, value: Column, *others: str) -> DataFrame:
    """others and value: a generator's output is not put into later expressions,
    which would compute the value once for each use."""
    return df.select(*others, F.explode(F.array(value)).alias(name))


def _plain(df: DataFrame, line: str, *others: str) -> DataFrame:
    """others and, as plain, a line's words in lower case, one space between."""
    out = _held(df, "_low", F.lower(line), *others)
    low = F.col("_low")
    odd = F.contains(low, F.lit("\t")) | F.contains(low, F.lit("\r")) | F.contains(low, F.lit("\x0b")) | F.contains(low, F.lit("\x0c"))
    out = _held(out, "_low", F.trim(F.when(odd, F.translate(low, "\t\x0b\x0c\r", "    ")).otherwise(low)), *others)
    return _held(out, "plain", F.when(F.contains(low, F.lit("  ")), F.regexp_replace(low, " +", " ")).otherwise(low), *others)


def _order(doc_id: Column, place: Column) -> Column:
    """One number for the place of a line in the corpus."""
    first = F.coalesce(doc_id.cast("decimal(20,0)"), F.lit(-(1 << 63)).cast("decimal(20,0)"))
    return (first * F.lit(1 << 32).cast("decimal(11,0)") + place.cast("decimal(11,0)")).cast("decimal(38,0)")


def _doc_and_place(first: Column) -> tuple[Column, Column]:
    """What `_order` has put into one number."""
    size = F.lit(1 << 32).cast("decimal(11,0)")
    place = F.pmod(first, size)
    doc = ((first - place) / size).cast("decimal(20,0)")
    return F.when(doc > F.lit(-(1 << 63)).cast("decimal(20,0)"), doc.cast("bigint")).alias("doc"), place.cast("int").alias("place")


def _pairs(docs: DataFrame) -> DataFrame:
    """(doc_id, place, c, b, p) of each line that has a word: its class and a
    hash of each word and the next."""
    each = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.posexplode(F.split("text", "\n")).alias("place", "line"))
    plain = _plain(each, "line", "doc_id", "place").where("plain <> ''")
    # the words are named inside a function, which does not copy them into a row
    pairs = F.transform(F.array(F.split("plain", " ")), lambda w: F.transform(w, lambda x, i: F.xxhash64(x, F.get(w, i + 1))))
    return _held(plain.select("doc_id", "place", *_class(F.col("plain")), "plain"), "p", F.get(pairs, F.lit(0)), "doc_id", "place", "c", "b")


def _class(plain: Column) -> tuple[Column, Column]:
    return F.xxhash64(plain).alias("c"), F.xxhash64(F.lit(SHINGLE), plain).alias("b")


def _dealt(docs: DataFrame, percent: int) -> DataFrame:
    """(t, c, l): a row for each token that a line deals, where l is null, and
    one for the line, where l is its place, the least number of its tokens, b and doc_id.

    Shingles are in order of their first pair of words. Each different pair
    among the first so many starts a shingle that no other one starts, so the
    shingles up to there hold the prefix. Of n shingles one occurs again only if
    four pairs in a row do, so no more than the repeated pairs less 3 do."""
    line = "doc_id", "place", "c", "b"
    n, repeated = F.greatest(F.size("p") - (SHINGLE - 1), F.lit(1)), F.size("p") - F.size(F.array_distinct("p"))
    held = _held(_pairs(docs), "repeated", repeated, *line, "p").select(*line, "p", n.alias("n"), "repeated")
    starts = F.slice("p", F.lit(1), F.col("n"))
    first = F.sort_array(F.when(F.col("repeated") > 0, F.array_distinct(starts)).otherwise(starts))
    again = F.greatest(F.col("repeated") - (SHINGLE - 2), F.lit(0))
    held = held.select(*line, "p", "n", F.greatest(F.col("n") - again, F.lit(1)).alias("least"), first.alias("first"))
    last = F.least(_prefix(F.col("n"), percent) + _several(F.col("n"), percent) - 1, F.size("first")) - 1
    held = _held(held, "upto", F.get("first", last), *line, "p", "n", "least")
    held = held.select(*line, "p", "least", "upto", F.explode(F.sequence(F.lit(-1), F.col("n") - 1)).alias("i"))
    held = held.where((F.col("i") < 0) | (F.get("p", F.col("i")) <= F.col("upto")))
    whole = F.col("i") < 0
    token = F.xxhash64(*[F.get("p", F.col("i") + k) for k in range(SHINGLE - 1)])
    own = F.xxhash64("c", "doc_id", "place")
    of_line = F.struct(F.col("place").cast("int").alias("place"), F.col("least").cast("int").alias("least"), "b", F.col("doc_id").alias("d"))
    return held.select(F.when(whole, own).otherwise(token).alias("t"), "c", F.when(whole, of_line).alias("l"))


def _tokens(words: Column) -> Column:
    """Sorted distinct hashes of the shingles."""
    n = F.size(words)
    gram = lambda x, i: F.xxhash64(x, *[F.get(words, i + k) for k in range(1, SHINGLE)])
    grams = F.transform(F.slice(words, F.lit(1), F.greatest(n - (SHINGLE - 1), F.lit(0))), gram)
    return F.sort_array(F.array_distinct(F.when(n < SHINGLE, F.array(F.xxhash64(F.array_join(words, " ")))).otherwise(grams)))


def _prefix(n: Column, percent: int) -> Column:
    return (n - F.floor((n * percent + 99) / 100) + 1).cast("int")


def _several(n: Column, percent: int) -> Column:
    """Tokens that prefixes longer by this less one share at least."""
    return F.greatest(F.lit(1), F.floor(_prefix(n, percent) / 2)).cast("int")


def _grade(n: Column) -> Column:
    """Quarter powers of two of a count."""
    return F.floor(4 * F.log2(n))


def _fits(a: Column, b: Column, percent: int) -> Column:
    return F.least(a, b) * 100 >= F.greatest(a, b) * percent


def _enough(a: Column, b: Column, ma: Column, mb: Column, i: Column, j: Column, percent: int) -> Column:
    """Whether sets of a and b tokens, of which ma and mb are not theirs alone, can
    be similar if the first token they share is at places i and j of those (from 1)."""
    most = F.least(i, j) + F.least(ma - i, mb - j)
    return most * (100 + percent) >= (a + b) * percent


def _broadcast_if_small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def _frequent(docs: DataFrame, of) -> DataFrame | None:
    """(_hot): at most HOT_SHARE tokens that are frequent in a sample; None if there are none."""
    seen = keep(of(docs.sample(HOT_SAMPLE, 1)).groupBy("t").count().where(F.col("count") >= HOT_LEAST), "line-sample")
    total = seen.agg(F.sum("count").alias("n")).first()["n"]
    if not total:
        return None
    found = seen.orderBy(F.desc("count"), "t").limit(HOT_SHARE)
    return keep(found.select(F.col("t").alias("_hot")), "line-frequent")


def _first_lines(docs: DataFrame, chosen: DataFrame) -> DataFrame:
    """(c, b, first, t): the sets of the chosen (c, b, first, doc, place)."""
    asked = keep(chosen.groupBy("doc").agg(F.collect_list(F.struct("place", "c", "b", "first")).alias("ask")), "line-asked")  # a document's lines
    own = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    both = own.join(F.broadcast(asked) if chosen.count() <= BROADCAST_ROWS else asked, own["doc_id"].eqNullSafe(F.col("doc")))
    parts = _held(both, "parts", F.split("text", "\n"), "ask")
    each = parts.select("parts", F.explode("ask").alias("a")).select("a.c", "a.b", "a.first", F.get("parts", F.col("a.place")).alias("line"))
    each = _plain(each, "line", "c", "b", "first")
    c, b = _class(F.col("plain"))
    each = each.where((F.col("c") == c) & (F.col("b") == b))  # rows of one doc_id may differ
    if docs.groupBy("doc_id").count().where("count > 1").limit(1).count():
        each = each.dropDuplicates(["c", "b"])
    return _held(each, "w", F.split("plain", " "), "c", "b", "first").select("c", "b", "first", _tokens(F.col("w")).alias("t"))


def matched_classes(docs: DataFrame, percent: int = PERCENT) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(doc_id, place, c, b) of every line, (c, b, first, times, least) of every class,
    and (c, b) of those that match an earlier one."""
    dealt = _dealt(docs, percent)
    hot = _frequent(docs, lambda d: _dealt(d, percent).where("l is null").select("t"))
    often = F.lit(False)
    if hot is not None:
        marked = dealt.join(F.broadcast(hot), (F.col("t") == F.col("_hot")) & F.col("l").isNull(), "left")
        often = F.col("often")
        dealt = marked.select(F.when(F.col("_hot").isNotNull(), F.xxhash64("t", "c")).otherwise(F.col("t")).alias("t"), "c", "l", F.col("_hot").isNotNull().alias("often"))
    # one exchange and one sort; a token's rows spill, and are not held
    of = Window.partitionBy("t")
    met = dealt.select("*", F.min("c").over(of).alias("low"), F.max("c").over(of).alias("high"))
    met = keep(met.where(F.col("l").isNotNull() | often | (F.col("low") != F.col("high"))).select("c", "l"), "line-met")
    lines = met.where("l is not null")
    spread = lines.select(F.col("l.d").alias("doc_id"), F.col("l.place").alias("place"), "c", F.col("l.b").alias("b"))
    at = _order(F.col("l.d"), F.col("l.place"))
    known = lines.groupBy("c", F.col("l.b").alias("b")).agg(F.min(at).alias("first"), F.count(F.lit(1)).alias("times"), F.min("l.least").alias("least"))
    known = keep(known, "line-classes")
    # a partner of least size asks for the fewest common tokens
    fewest = _several(F.floor((F.col("least") * percent + 99) / 100), percent)
    meeting = met.where("l is null").groupBy("c").agg(F.count(F.lit(1)).alias("met"))
    chosen = known.join(meeting, "c").where(F.col("met") >= fewest)
    chosen = keep(chosen.select("c", "b", "first"), "line-chosen")
    sets = keep(_first_lines(docs, chosen.select("*", *_doc_and_place(F.col("first")))), "line-sets")

    # tokens are counted where they meet; those of one class alone are the
    # rarest, so only their number matters for the places of the others. A rank
    # holds the quarter power of two of the count and most of the token.
    rows = sets.select("c", "b", F.size("t").alias("n"), F.explode("t").alias("token"))
    hot = _frequent(sets, lambda d: d.select(F.explode("t").alias("t")))
    if hot is not None:
        of_hot = rows.join(F.broadcast(hot), F.col("token") == F.col("_hot"), "left_semi").groupBy(F.col("token").alias("_hot")).agg(F.count(F.lit(1)).alias("df"))
        of_hot = keep(of_hot, "line-counts")
        common = rows.join(F.broadcast(of_hot), F.col("token") == F.col("_hot")).drop("_hot")
        rows = rows.join(F.broadcast(of_hot), F.col("token") == F.col("_hot"), "left_anti")
    counted = rows.select("*", F.count(F.lit(1)).over(Window.partitionBy("token")).alias("df"))
    counted = (counted if hot is None else counted.unionByName(common)).where("df > 1")
    rank = F.shiftleft(_grade(F.col("df")), 56).bitwiseOR(F.shiftrightunsigned("token", 8))
    ranked = counted.groupBy("c", "b", "n").agg(F.sort_array(F.collect_list(rank)).alias("s"))  # a line's tokens
    m = F.size("s")
    posted = ranked.select("c", "b", "n", m.alias("m"), F.posexplode(F.slice("s", F.lit(1), F.greatest(_prefix(F.col("n"), percent) - (F.col("n") - m), F.lit(0)))).alias("i", "token"))
    posted = keep(posted.withColumn("i", F.col("i") + 1).join(_broadcast_if_small(chosen), ["c", "b"]), "line-postings")

    own = "c", "b", "first", "n", "m", "i"

    def pairs(left: DataFrame, right: DataFrame) -> DataFrame:
        a, b = (x.select("token", *[F.col(c).alias(c + k) for c in own]) for x, k in ((left, "_a"), (right, "_b")))
        near = (F.col("first_a") < F.col("first_b")) & _fits(F.col("n_a"), F.col("n_b"), percent)
        near &= _enough(*[F.col(c + k) for c in ("n", "m", "i") for k in ("_a", "_b")], percent)
        return a.join(b, "token").where(near).select("c_a", "b_a", "c_b", "b_b").distinct()

    def verified(candidates: DataFrame) -> DataFrame:
        x, y = (sets.select(F.col("c").alias("c" + k), F.col("b").alias("b" + k), F.col("t").alias("t" + k)) for k in ("_a", "_b"))
        both = candidates.join(x, ["c_a", "b_a"]).join(y, ["c_b", "b_b"])
        same = F.size(F.array_intersect("t_a", "t_b"))
        return both.where(same * 100 >= (F.size("t_a") + F.size("t_b") - same) * percent).select(F.col("c_b").alias("c"), F.col("b_b").alias("b")).distinct()

    grade = F.shiftright("token", 56)
    small, large = (posted.where(x) for x in (grade <= _grade(F.lit(SMALL_TOKEN)), grade > _grade(F.lit(SMALL_TOKEN))))
    earliest = large.groupBy("token").agg(F.min_by(F.struct(*own), "first").alias("e")).select("token", "e.*")
    candidates = pairs(small, small).union(pairs(earliest, large))
    gone = keep(verified(candidates.distinct()), "line-matched")
    rest = large.join(gone, ["c", "b"], "left_anti")
    more = keep(verified(pairs(large, rest)), "line-matched-later")
    return spread, known, gone.union(more).distinct()


def dropped_lines(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(doc_id, place) of the lines that go."""
    spread, known, matched = matched_classes(docs, percent)
    flag = matched.withColumn("_m", F.lit(True))
    marked = known.join(flag, ["c", "b"], "left").where(F.col("_m") | (F.col("times") > 1)).select("c", "b", "first", F.coalesce("_m", F.lit(False)).alias("_m"))
    marked = keep(marked, "line-marked")
    each = spread.join(_broadcast_if_small(marked), ["c", "b"])
    return each.where(F.col("_m") | (_order(F.col("doc_id"), F.col("place")) != F.col("first"))).select("doc_id", "place")


def drop_lines(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """docs with their text's matched lines removed, and the columns n_lines
    and n_removed. A text that loses all its lines is empty."""
    gone = dropped_lines(docs, percent).groupBy("doc_id").agg(F.collect_set("place").alias("_gone"))
    gone = keep(gone, "line-gone").withColumnRenamed("doc_id", "_doc")
    both = docs.join(_broadcast_if_small(gone), docs["doc_id"].eqNullSafe(F.col("_doc")), "left")
    both = both.withColumn("_parts", F.split("text", "\n"))
    parts = F.col("_parts")
    n = F.when(F.col("text").isNull(), F.lit(0)).otherwise(F.size(parts))
    places = F.array_except(F.sequence(F.lit(0), n - 1), F.col("_gone"))
    left = F.when(F.col("_gone").isNull(), F.col("text")).otherwise(F.array_join(F.transform(places, lambda i: F.get(parts, i)), "\n"))
    removed = F.when(F.col("_gone").isNull(), F.lit(0)).otherwise(F.size("_gone"))
    rest = [c for c in docs.columns if c not in ("text", "n_lines", "n_removed")]
    return both.select(*[docs[c] for c in rest], n.cast("bigint").alias("n_lines"), removed.cast("bigint").alias("n_removed"), left.alias("text"))
