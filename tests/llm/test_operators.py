import hashlib
import io
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from conftest_llm import prose
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from series_speech.llm import chat_format, decontaminate, hashing, line_dedup, ngram_join, quality_classifier, quality_rules, shards, source_mix, token_store, warc_store
from series_speech.llm.queries import QUERIES

# 1 quality classifier


def test_fit_sees_late_parts_and_one_row_of_an_identifier(spark):
    """Texts that differ only at their ends are told apart; a repeated identifier counts once."""
    common = prose(3) * 40
    rows = [(k, common + (" fine words here" if k % 2 else " ##zz 00 ##zz") * 300) for k in range(60)]
    docs = spark.createDataFrame(rows + [rows[0]] * 500, "doc_id bigint, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(60)], "doc_id bigint, label int")
    model = quality_classifier.fit(docs, labels, max_chars=1024)
    assert model == quality_classifier.fit(docs.dropDuplicates(), labels, max_chars=1024)
    got = {r["doc_id"]: r["score"] for r in quality_classifier.score(docs, model).collect()}
    assert all((got[k] >= 0.5) == bool(k % 2) for k in range(60))


def test_classifier_on_held_out_rows(spark, small):
    sf = small.replace("0.001", "0.1")
    got = QUERIES["op1_quality_classifier"](spark, sf).toPandas()
    labels = spark.read.parquet(f"{sf}/labels.parquet").toPandas().merge(got, on="doc_id")
    for d, h in zip(got.doc_id, got.held_out):
        assert h == (zlib.crc32(str(d).encode()) % 3 == 1)
    held = labels[labels.held_out]
    assert (held.predicted == held.quality).mean() > 0.95
    assert held[held.quality == 1].score.mean() - held[held.quality == 0].score.mean() > 0.6
    assert ((got.score >= 0) & (got.score <= 1)).all()


def test_classifier_odd_rows(spark, odd_docs, no_docs):
    labels = spark.createDataFrame([(1, 1), (5, 0), (7, None)], "doc_id bigint, label int")
    model = quality_classifier.fit(odd_docs, labels)
    assert quality_classifier.score(odd_docs, model).where("score BETWEEN 0 AND 1").count() == 10
    none = quality_classifier.fit(no_docs, labels.limit(0))
    assert quality_classifier.score(no_docs, none).count() == 0


# 2 token store


@pytest.fixture(scope="module")
def tokenizer():
    return pytest.importorskip("series_speech._tokenizer_assets").path("word_bpe_49k.json")


def test_tokens_round_trip(spark, small, tokenizer):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(tokenizer)
    got = {r["doc_id"]: r for r in QUERIES["op2_token_store"](spark, small).collect()}
    start = 0
    for d, text in sorted(spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()):
        ids = [*lib.encode(text or "", add_special_tokens=False).ids, 1]
        r = got[d]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(st.one_of(st.characters(codec="utf-8"), st.sampled_from("aB é.,'!_ 1\t\n\x1c")), max_size=40), min_size=1, max_size=4))
def test_word_memo_encodes_as_the_library(texts):
    from tokenizers import Tokenizer

    path = pytest.importorskip("series_speech._tokenizer_assets").path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    got = token_store.word_encoder(path, True).encode_many(texts)
    assert [np.frombuffer(g, "<u2").tolist() for g in got] == [lib.encode(t, add_special_tokens=False).ids for t in texts]


def test_frames_are_read_alone_and_checked():
    out = io.BytesIO()
    w = token_store.FrameWriter(out)
    for k in range(50):
        w.add(bytes([k]) * (k + 1))
    w.close()
    raw = out.getvalue()
    r = token_store.FrameReader(io.BytesIO(raw), len(raw))
    assert len(r) == 50 and r.frame(7) == b"\x07" * 8 and list(r.frames(3, 6)) == [b"\x03" * 4, b"\x04" * 5, b"\x05" * 6]
    broken = bytearray(raw)
    broken[int(r.starts[10]) + int(r.sizes[10]) - 1] ^= 1
    with pytest.raises(Exception):
        token_store.FrameReader(io.BytesIO(bytes(broken)), len(raw)).frame(10)
    import zstandard

    assert zstandard.ZstdDecompressor().decompressobj().decompress(raw) == b"\x00"


def test_token_store_odd_rows(spark, odd_docs, no_docs, tokenizer):
    manifest, path = token_store.store(spark, odd_docs, tokenizer)
    rows = token_store.read_tokens(manifest, path).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter([1, 2, 3, None, 5, 6, 7, 7, 8, 9])
    assert {r["doc_id"]: r["n_tokens"] for r in rows}[2] == 1
    ordered = sorted(rows, key=lambda r: r["start"])
    assert all(a["start"] + a["n_tokens"] == b["start"] for a, b in zip(ordered, ordered[1:]))
    one = manifest.first()["file"]
    assert token_store.read_documents(f"{path}/{one}", {5}).keys() <= {5}
    assert token_store.read_tokens(*token_store.store(spark, no_docs, tokenizer)).count() == 0


def test_words_only_where_the_tokenizer_allows(spark):
    """A tokenizer that keeps case and spaces encodes texts whole."""
    from series_speech import _tokenizer_assets
    from tokenizers import Tokenizer

    for name, able in (("word_bpe_49k.json", True), ("byte_bpe_50k.json", False)):
        path = _tokenizer_assets.path(name)
        assert token_store.splits_words(path) == able
        texts = ["Hello world,  it's A test.", "", "x\ny ..."]
        lib = Tokenizer.from_file(path)
        encoder = token_store.WordEncoder(path)
        want = [lib.encode(x, add_special_tokens=False).ids for x in texts]
        assert [np.frombuffer(x, f"<u{encoder.width}").tolist() for x in encoder.encode_many(texts)] == want
    with pytest.raises(ValueError):
        token_store.WordEncoder(path, by_words=True)


# 3 chat formatting


texts = st.text(st.sampled_from("<|/sINST[]>\\ \nü_kaE"), max_size=30)


def _formatted(spark, turns):
    df = spark.createDataFrame([(1, turns)], f"conv_id bigint, turns {chat_format.TURN_TYPE}")
    return chat_format.format_turns(df)


def test_formatting_is_reversible(spark):
    r = random.Random(1)
    pieces = [*chat_format.CONTROL, "<|im_end|>", "<\\|", "\\", "a", " ", "\n", "<", "[", "é", "</s>[INST] ok [/INST]"]
    rows = [(k, [{"role": r.choice(["user", "assistant", "system", "", "<|x", "a\\nb\n\\"]), "text": "".join(r.choice(pieces) for _ in range(r.randrange(9)))} for _ in range(r.randrange(5))]) for k in range(300)]
    df = spark.createDataFrame(rows, f"conv_id bigint, turns {chat_format.TURN_TYPE}")
    done = chat_format.format_turns(df)
    back = {x["conv_id"]: x for x in done.select("conv_id", "formatted", chat_format.parse_turns(F.col("formatted")).alias("t"), chat_format.loss_text(F.col("formatted"), F.col("loss")).alias("l")).collect()}
    for k, turns in rows:
        assert [(t["role"], t["text"]) for t in back[k]["t"]] == [(t["role"], t["text"]) for t in turns]
        assert back[k]["l"] == "".join(t["text"] for t in turns if t["role"] == "assistant")
        marks = back[k]["formatted"].count("<|")
        assert marks == 2 * len(turns)


def test_layouts_by_fingerprint(spark):
    j = [
        (1, '{"prompt": "p", "response": "r"}'), (2, '{"messages": [{"role": "user", "content": "a"}, {"role": "assistant", "content": "b"}]}'),
        (3, '{"conversations": [{"from": "human", "value": "a"}, {"from": "gpt", "value": null}]}'), (4, '{"instruction": "i", "input": "", "output": "o"}'), (5, '{"what": 1}'), (6, None), (7, "not json"),
    ]
    got = {r["conv_id"]: r for r in chat_format.json_to_turns(spark.createDataFrame(j, "id bigint, j string"), "j", "id").collect()}
    turns = lambda k: None if got[k]["turns"] is None else [tuple(t) for t in got[k]["turns"]]
    assert turns(1) == [("user", "p"), ("assistant", "r")] and turns(2) == [("user", "a"), ("assistant", "b")]
    assert turns(3) == [("user", "a"), ("assistant", "")] and turns(4) == [("user", "i"), ("assistant", "o")]
    assert turns(5) is None and turns(6) is None and turns(7) is None
    table = spark.createDataFrame([(1, "q", "a", "extra")], "id bigint, question string, answer string, note string")
    assert [tuple(t) for t in chat_format.to_turns(table, "id").first()["turns"]] == [("user", "q"), ("assistant", "a")]
    with pytest.raises(ValueError):
        chat_format.to_turns(spark.range(1))


def test_chat_odd_rows(spark):
    rows = [(1, 0, "user", None), (1, None, "assistant", "last"), (1, 0, "user", None), (None, 0, None, "x"), (2, 0, "assistant", "y" * 200_000)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("formatted", F.lit(1))
    got = {r["conv_id"]: r for r in chat_format.digest(chat_format.format_turns(chat_format.to_turns(df))).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["turns_sha256"] == hashlib.sha256(b"user\n\nuser\n\nassistant\nlast\n").hexdigest()
    assert got[None]["n_turns"] == 1 and got[2]["loss_chars"] == 200_000
    assert chat_format.digest(chat_format.format_turns(chat_format.to_turns(df.limit(0)))).count() == 0


def test_json_records_with_more_fields(spark):
    """Extra known fields, empty lists and incomplete first messages lose no record."""
    j = [
        (1, '{"prompt":"p","messages":[{"role":"user","content":"a"}]}'), (2, '{"system":"s","instruction":"q","input":"","output":"o"}'),
        (3, '{"prompt":"p","response":"r","input":"i"}'), (4, '{"question":"q","answer":"a","prompt":"p"}'), (5, '{"messages":[]}'),
        (6, '{"messages":[{"role":"user"},{"role":"assistant","content":"b"}]}'), (7, '{"prompt":"p"}'), (8, '{"prompt":"p","response":"r","messages":[]}'),
        (9, '{"Prompt":"P","Response":"R"}'), (10, '{"MESSAGES":[{"Role":"user","content":"a"},{"role":"assistant","Content":"b"}]}'), (11, None), (12, "no record"),
    ]
    got = {r["conv_id"]: r["turns"] and [tuple(t) for t in r["turns"]] for r in chat_format.json_to_turns(spark.createDataFrame(j, "id bigint, j string"), "j", "id").collect()}
    assert got == {
        1: [("user", "a")], 2: [("user", "q"), ("assistant", "o")], 3: [("user", "p"), ("assistant", "r")], 4: [("user", "q"), ("assistant", "a")],
        5: [], 6: [("user", ""), ("assistant", "b")], 7: None, 8: [("user", "p"), ("assistant", "r")],
        9: [("user", "P"), ("assistant", "R")], 10: [("user", "a"), ("assistant", "b")], 11: None, 12: None,
    }


# 4 quality rules


def _measures(text):
    w = (text or "").encode().split()
    w = [x.decode() for x in w]
    grams = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    covered = {i + k for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if x.encode().split()]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


@pytest.mark.parametrize("bits", [0, 1, 64])
@pytest.mark.parametrize("index_bits", [2, 24])
def test_repeats_under_clashing_hashes(spark, monkeypatch, bits, index_bits):
    """Windows that share a hash, interleaved, in the form for short and for long texts."""
    monkeypatch.setattr(quality_rules, "_INDEX_BITS", index_bits)
    texts = ["a b c x y z a b c x y z", "a b c d e f g h", "a a a a a", "p q r s p q r t p q r", "a b", ""]
    texts.append(" ".join(f"w{k * k % 31}" for k in range(300)))
    df = spark.createDataFrame([(k, t.split()) for k, t in enumerate(texts)], "k int, w array<string>")
    whole = F.transform(F.slice("w", 1, F.greatest(F.size("w") - 2, F.lit(0))), lambda x, i: F.xxhash64(x, F.get("w", i + 1), F.get("w", i + 2)))
    few = F.transform(whole, lambda x: {0: F.lit(7).cast("bigint"), 1: F.shiftleft(F.pmod(x, F.lit(2)), 40), 64: x}[bits])
    got = dict(df.withColumn("h", few).select("k", quality_rules._repeat_words(F.col("w"), F.col("h"))).collect())
    assert got == {k: _measures(t)[4] for k, t in enumerate(texts)}


def test_measures_against_brute_force(spark, odd_docs):
    r = random.Random(3)
    extra = [(100 + k, "".join(r.choice(["a", "b", "é", " ", " ", "\n", "\t", "\x0b", "#", "|", "a b a b "]) for _ in range(r.randrange(80)))) for k in range(200)]
    docs = odd_docs.select("doc_id", "text").union(spark.createDataFrame(extra, "doc_id bigint, text string"))
    want = Counter((d, *_measures(t)) for d, t in docs.collect())
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    assert Counter(tuple(x) for x in quality_rules.judge(docs).select(*cols).collect()) == want


def test_rules_keep_clean_and_drop_bad(spark, odd_docs, no_docs, small):
    plan = quality_rules.judge(odd_docs)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan
    kept = quality_rules.keep_good(odd_docs)
    assert kept.columns == odd_docs.columns and {r["doc_id"] for r in kept.collect()} >= {1, None, 7}
    assert quality_rules.keep_good(no_docs).count() == 0
    docs = spark.read.parquet(f"{small.replace('0.001', '0.1')}/documents.parquet")
    labels = spark.read.parquet(f"{small.replace('0.001', '0.1')}/labels.parquet")
    j = quality_rules.judge(docs).join(labels, "doc_id").where("NOT base_failed").groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("k")).collect()
    share = {r["quality"]: r["k"] for r in j}
    assert share[1] > 0.99 and share[0] < 0.05


# 5 mixing


def test_water_filling_is_feasible_and_near(spark, small):
    docs = spark.read.parquet(f"{small.replace('0.001', '0.1')}/documents.parquet")
    plan = source_mix.mix_plan(docs, (5, 2, 1)).toPandas()
    again = source_mix.mix_plan(docs.repartition(7), (5, 2, 1)).toPandas()
    assert sorted(map(tuple, plan.astype(str).values)) == sorted(map(tuple, again.astype(str).values))
    by = plan.groupby("source").agg(size=("size", "sum"), source_size=("source_size", "max"), target=("target", "max"), taken=("taken", "sum"), largest=("size", "max"))
    assert (by["size"] == by.source_size).all() and (by.target <= 3 * by["size"] + 1e-6).all()
    assert ((by.taken - by.target).abs() <= by.largest / 2 + 1).all()
    assert (plan.taken <= 3 * plan["size"]).all() and abs(by.target.sum() - by["size"].sum()) < 1


def test_excess_is_dealt_again(spark):
    sizes = spark.createDataFrame([("a", 10, 8.0), ("b", 100, 1.0), ("c", 100, 1.0), (None, 0, 5.0)], "source string, source_size bigint, weight double")
    got = {r["source"]: r["target"] for r in source_mix.water_fill(sizes, None, 3).collect()}
    assert got["a"] == 30 and got[None] == 0 and got["b"] == got["c"] == pytest.approx(90)
    full = {r["source"]: r["target"] for r in source_mix.water_fill(sizes, 10_000, 3).collect()}
    assert full == {"a": 30, "b": 300, "c": 300, None: 0}


def test_mix_odd_rows(spark, odd_docs, no_docs):
    plan = source_mix.mix_plan(odd_docs, (5, 2, 1)).collect()
    assert len(plan) == 10 and all(r["taken"] == r["repeats"] * r["size"] for r in plan)
    out = source_mix.mix_stage(odd_docs, (5, 2, 1))
    assert out.columns == odd_docs.columns
    assert out.count() == sum(r["repeats"] for r in plan)
    unique = odd_docs.where("doc_id <> 7 OR doc_id IS NULL")
    assert source_mix.mix_stage(unique, (5, 2, 1)).count() == sum(r["repeats"] for r in source_mix.mix_plan(unique, (5, 2, 1)).collect())
    assert source_mix.mix_plan(no_docs, (5, 2, 1)).count() == 0 and source_mix.mix_stage(no_docs, (5, 2, 1)).count() == 0


# 6 line dedup


def _lines_brute(rows):
    known, gone = [], defaultdict(set)
    for d, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        for k, line in enumerate((text or "").split("\n")):
            w = line.lower().split()
            if not w:
                continue
            s = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)}
            if any(100 * len(s & o) >= 80 * len(s | o) for o in known):
                gone[d].add(k)
            known.append(s)
    return gone


@pytest.mark.parametrize("limit", [2, 16])
def test_lines_against_brute_force(spark, monkeypatch, limit):
    monkeypatch.setattr(line_dedup, "SMALL_TOKEN", limit)
    r = random.Random(5)
    base = [[f"t{r.randrange(400)}" for _ in range(r.choice([3, 8, 20, 40]))] for _ in range(15)]
    rows = []
    for d in range(80):
        out = []
        for _ in range(r.randrange(5)):
            line = list(r.choice(base))
            for _ in range(r.choice([0, 0, 1, 2])):
                line[r.choice([0, -1, r.randrange(len(line))])] = f"n{r.randrange(9999)}"
            out.append("  ".join(line) if r.random() < 0.2 else " ".join(line))
        rows.append((d, "\n".join(out)))
    rows += [(None, rows[0][1]), (500, None), (501, "")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = _lines_brute(rows)
    got = defaultdict(set)
    for x in line_dedup.dropped_lines(docs).collect():
        got[x["doc_id"]].add(x["place"])
    assert {k: v for k, v in got.items() if v} == {k: v for k, v in want.items() if v}


def test_lines_odd_rows(spark, odd_docs, no_docs):
    out = line_dedup.drop_lines(odd_docs.withColumn("n_lines", F.lit("clash")))
    got = {r["doc_id"]: r for r in out.collect()}
    assert out.count() == 10 and got[2]["text"] is None and got[3]["text"] == "" and got[9]["n_removed"] == 1
    assert line_dedup.drop_lines(no_docs).count() == 0
    plan = line_dedup.dropped_lines(odd_docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_lines_deal_narrow_rows(spark):
    """A token's row holds its hash and its class only; a line's own row has the rest, once."""
    text = " ".join(f"w{i}" for i in range(30)) + "\n\n" + "a b " * 10 + "\nshort"
    rows = line_dedup._dealt(spark.createDataFrame([(4, text), (None, "short"), (6, None)], "doc_id bigint, text string"), 80).collect()
    assert set(rows[0].asDict()) == {"t", "c", "l"}
    lines = {(r["l"]["d"], r["l"]["place"]): r for r in rows if r["l"] is not None}
    assert {k: r["l"]["least"] for k, r in lines.items()} == {(4, 0): 26, (4, 2): 2, (4, 3): 1, (None, 0): 1}
    assert lines[4, 3]["c"] == lines[None, 0]["c"] and lines[4, 3]["l"]["b"] == lines[None, 0]["l"]["b"]
    tokens = Counter(r["c"] for r in rows if r["l"] is None)
    assert tokens[lines[4, 0]["c"]] == 6 + 3 - 1 and tokens[lines[4, 3]["c"]] == 2


# 7 n-gram join


def _components_brute(rows):
    sets = []
    for _, t in rows:
        w = (t or "").lower().split()
        sets.append(frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                up[root(i)] = root(j)
    least = defaultdict(list)
    for i, (d, _) in enumerate(rows):
        least[root(i)].append(d)
    return {d: (len(sets[i]), min(x for x in least[root(i)] if x is not None)) for i, (d, _) in enumerate(rows) if d is not None}


@pytest.mark.parametrize("seed", [1, 2])
def test_join_against_brute_force(spark, monkeypatch, seed):
    """Groups of near copies around centres, with large buckets and small groups."""
    monkeypatch.setattr(ngram_join, "SMALL_BUCKET", 3)
    monkeypatch.setattr(ngram_join, "GROUP", 4)
    r = random.Random(seed)
    shared = [f"s{k}" for k in range(55)]
    rows = []
    for c in range(6):
        base = [f"c{c}w{r.randrange(10**6)}" for _ in range(r.choice([6, 40, 120]))] + (shared if c % 2 else [])
        for _ in range(30):
            t = list(base)
            for _ in range(r.choice([0, 1, 1, 2, 3, 4])):
                t[r.randrange(len(t))] = f"m{r.randrange(10**9)}"
            rows.append((len(rows), " ".join(t)))
    rows += [(1000, None), (1001, ""), (1002, "a b"), (1003, "A  b"), (1004, "a b c")]
    r.shuffle(rows)
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in ngram_join.similarity_components(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == _components_brute(rows)


def test_words_of_one_pattern_stay_apart(spark):
    """A Thue-Morse word and its complement agree under any sum of powers."""
    bits = [bin(k).count("1") % 2 for k in range(1024)]
    x, y = ("".join("ab"[b ^ flip] for b in bits) for flip in (0, 1))
    rows = [(1, x + " one two three four five"), (2, y + " one two three four five"), (3, x), (4, y), (5, x.upper())]
    got = {r["doc_id"]: r["component_id"] for r in ngram_join.similarity_components(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {1: 1, 2: 2, 3: 3, 4: 4, 5: 3}
    hashes = hashing.word_hashes([b" ".join(w.encode() for w in (x, y, x[:32], y[:32], x[:33], "a", "b", "ab", "A", "aB"))])[0].tolist()
    assert len(set(hashes)) == 8 and hashes[5] == hashes[8] and hashes[7] == hashes[9]


@pytest.mark.parametrize("flush", [50, 1_000_000])
def test_frequent_tokens_settle_where_they_are_dealt(spark, monkeypatch, flush):
    monkeypatch.setattr(ngram_join, "FLUSH", flush)
    common = " ".join(f"c{k}" for k in range(60))
    rows = [(k, f"{common} " + " ".join(f"d{k // 2}x{j}" for j in range(60 if k % 3 else 2))) for k in range(60)]
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in ngram_join.similarity_components(spark.createDataFrame(rows, "doc_id bigint, text string").repartition(4)).collect()}
    assert got == _components_brute(rows)


def test_join_odd_rows(spark, odd_docs, no_docs):
    got = ngram_join.similarity_components(odd_docs).collect()
    assert len(got) == 10 and {r["doc_id"]: r["component_id"] for r in got}[7] == 1
    kept = ngram_join.keep_first(odd_docs)
    assert kept.columns == odd_docs.columns and Counter(r["doc_id"] for r in kept.collect()) == Counter([1, 2, 3, None, 5, 6, 8, 9])
    assert ngram_join.similarity_components(no_docs).count() == 0 and ngram_join.keep_first(no_docs).count() == 0


# 8 sharding


def _jump(key, n):
    b, j = -1, 0
    while j < n:
        b, key = j, (key * shards.MULTIPLIER + 1) % 2**64
        j = int((b + 1) * ((1 << 31) / ((key >> 33) + 1)))
    return b


def test_jump_hash(spark):
    keys = [0, 1, 7, -1, -(2**63), 2**63 - 1, *random.Random(1).sample(range(2**40), 200)]
    df = spark.createDataFrame([(k,) for k in keys], "k bigint")
    counts = [1, 8, 9, 100, 1000]
    for r in df.select("k", shards.jump_shards(F.col("k"), counts).alias("s")).collect():
        assert list(r["s"]) == [_jump(r["k"] % 2**64, n) for n in counts]


def test_slots_and_growth(spark, odd_docs, no_docs, tmp_path):
    m = shards.shard_manifest(odd_docs.union(odd_docs), 3).collect()
    by = defaultdict(list)
    for r in m:
        by[r["shard"]].append(r["slot"])
        assert r["grown_shard"] in (r["shard"], 3)
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and len(m) == 20
    out = shards.shard_stage(odd_docs, 4)
    assert out.count() == 10 and set(out.columns) == {*odd_docs.columns, "slot"}
    assert shards.shard_manifest(no_docs, 3).count() == 0 and shards.shard_stage(no_docs, 3).count() == 0
    shards.write_shards(odd_docs.drop("shard"), f"file://{tmp_path}/s", 3)
    assert spark.read.parquet(f"file://{tmp_path}/s").count() == 10


# 9 decontamination


def test_copies_edits_and_clean_documents(spark):
    r = random.Random(2)
    items = [(k, " ".join(f"b{r.randrange(300)}" for _ in range(r.choice([6, 30, 60])))) for k in range(12)]
    rows, want = [], set()
    for d in range(120):
        text = [f"d{r.randrange(3000)}" for _ in range(r.randrange(20, 200))]
        if d % 3 == 0:
            k = r.randrange(12)
            copy = items[k][1].split()
            if len(copy) > 10:
                for _ in range(len(copy) // 8):
                    i = r.randrange(len(copy))
                    copy[i : i + 1] = r.choice([[], [f"x{i}"], [copy[i], "added"]])
            if d % 2:
                copy = [c.upper() + "," for c in copy]
            text[10:10] = copy
            want.add((d, k))
        rows.append((d, " ".join(text)))
    rows += [(900, None), (901, "")]
    bench = spark.createDataFrame([*items, (50, None), (51, "")], "item_id bigint, text string").withColumn("doc_id", F.lit(1))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {(x["doc_id"], x["item_id"]) for x in decontaminate.contaminated(docs, bench).collect()}
    assert got == want
    assert decontaminate.drop_contaminated(docs, bench).count() == len(rows) - len({d for d, _ in want})
    assert decontaminate.contaminated(docs.limit(0), bench).count() == 0 and decontaminate.contaminated(docs, bench.limit(0)).count() == 0


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 4), min_size=1, max_size=8), st.lists(st.integers(0, 4), max_size=12))
def test_alignment_score(a, b):
    h = np.zeros((len(a) + 1, len(b) + 1), int)
    for i in range(1, len(a) + 1):
        for j in range(1, len(b) + 1):
            s = decontaminate.MATCH if a[i - 1] == b[j - 1] else decontaminate.MISMATCH
            h[i, j] = max(0, h[i - 1, j - 1] + s, h[i - 1, j] - decontaminate.GAP, h[i, j - 1] - decontaminate.GAP)
    score, first, end = decontaminate.align(np.array(a, np.uint64), np.array(b, np.uint64))
    assert score == h.max() and 0 <= first <= end <= len(b)


def test_seeds_against_whole_texts(spark, small):
    norm = lambda t: " ".join("".join(c if c.isalnum() or ord(c) > 127 else " " for c in t).lower().split())
    sf = small.replace("0.001", "0.01")
    docs = [(r["doc_id"], norm(r["text"])) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    bench = [(r["item_id"], norm(r["text"])) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    want = {(d, k) for d, t in docs for k, b in bench if b in t}
    assert {(r["doc_id"], r["item_id"]) for r in QUERIES["op9_decontaminate"](spark, sf).collect()} == want


@pytest.mark.parametrize("copies", [25, 1000])
def test_frequent_edited_copies(spark, copies):
    """Seeds that survive an edit are as frequent as its copies; all copies are found."""
    item = [f"i{k}" for k in range(30)]
    edited = " ".join(f"e{k}" if k % 5 == 4 else w for k, w in enumerate(item))
    docs = spark.createDataFrame([(d, f"own{d} text {edited} own{d} end") for d in range(copies)], "doc_id bigint, text string")
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id bigint, text string")
    got = {r["doc_id"]: r["score"] for r in decontaminate.contaminated(docs, bench).collect()}
    assert set(got) == set(range(copies)) and all(abs(s - (2 * 24 - 5) / 60) < 1e-9 for s in got.values())


def test_blocks_never_split_an_item(spark, monkeypatch):
    """An identifier with several texts gives one row, whatever the blocks."""
    texts = [prose(k, 30) for k in range(4)]
    bench = spark.createDataFrame([(1, texts[0]), (2, texts[1]), (2, texts[1]), (2, texts[2]), (3, texts[3])], "item_id bigint, text string")
    docs = spark.createDataFrame([(1, texts[1] + " and " + texts[2]), (2, texts[0] + " x " + texts[3])], "doc_id bigint, text string")
    for words in (10, 70, 100_000):
        monkeypatch.setattr(decontaminate, "BLOCK_WORDS", words)
        got = Counter((r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, bench).collect())
        assert got == Counter([(1, 2), (2, 1), (2, 3)])


def test_edited_copies_on_the_tables(spark, small):
    """Edited passages put into real documents: recall against alignment of whole texts."""
    r = random.Random(4)
    bench = spark.read.parquet(f"{small}/benchmark.parquet")
    items = [(x["item_id"], x["text"].split()) for x in bench.collect() if x["text"]]
    rows, want = [], set()
    for k, x in enumerate(spark.read.parquet(f"{small}/documents.parquet").collect()):
        item, words = r.choice(items)
        copy = [y for w in words for y in (r.choice([[], ["edited"], [w, "more"]]) if r.random() < 0.15 else [w])]
        text = (x["text"] or "").split()[:400]
        rows.append((k, " ".join(text[:200] + copy + text[200:])))
        a, b = (decontaminate._words([t.encode()])[0] for t in (" ".join(words), rows[-1][1]))
        if len(a) and decontaminate.align(a, b)[0] / (decontaminate.MATCH * len(a)) >= decontaminate._share(len(a), decontaminate.THRESHOLD):
            want.add((k, item))
    got = {(x["doc_id"], x["item_id"]) for x in decontaminate.contaminated(spark.createDataFrame(rows, "doc_id bigint, text string"), bench).collect()}
    assert len(want) > 100 and len(want & got) >= 0.99 * len(want)


def test_decisions_are_made_row_by_row(spark):
    """Null and repeated identifiers: a row goes for its own text only."""
    item, other = prose(1, 30), prose(2, 30)
    bench = spark.createDataFrame([(None, item), (None, other), (4, prose(3, 30))], "item_id bigint, text string")
    rows = [(None, "a " + item), (None, prose(5)), (7, "b " + other), (7, prose(6)), (8, prose(7)), (9, None), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert Counter((r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, bench).collect()) == Counter([(None, None), (7, None)])
    assert Counter(tuple(r) for r in decontaminate.drop_contaminated(docs, bench).collect()) == Counter([rows[1], *rows[3:]])


def test_first_of_each_component_row_by_row(spark):
    near = lambda i: prose(i, 200) + " more"
    rows = [
        (1, prose(1)), (5, prose(1)), (5, prose(2)),  # the copy goes, the other row of its doc_id stays
        (None, prose(3)), (None, prose(3)), (None, prose(4)), (6, prose(4)),  # copies without an identifier
        (8, prose(8, 200)), (8, near(8)), (None, prose(9, 200)), (None, near(9)),  # near copies with one identifier
        (10, None), (None, ""),
    ]
    kept = [tuple(r) for r in ngram_join.keep_first(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()]
    sure = [(1, prose(1)), (5, prose(2)), (None, prose(3)), (6, prose(4)), (10, None), (None, "")]
    assert len(kept) == 8 and Counter(k for k in kept if k in sure) == Counter(sure)
    assert len({*kept} & {(8, prose(8, 200)), (8, near(8))}) == 1 and len({*kept} & {(None, prose(9, 200)), (None, near(9))}) == 1


def test_windows_against_whole_texts():
    """Scattered edits, short items, frequent words: windows lose no alignment."""
    r = random.Random(11)
    found = 0
    for _ in range(1500):
        length, kinds, rate = r.choice([1, 2, 3, 5, 7, 8, 15, 18, 30]), r.choice([3, 1000]), r.choice([0, 0.2, 0.33, 0.4])
        item = [f"w{r.randrange(kinds)}" for _ in range(length)]
        text = [f"w{r.randrange(kinds)}" if r.random() < 0.5 else f"z{r.randrange(99)}" for _ in range(r.randrange(120))]
        edited = [x for w in item for x in (r.choice([[], ["x"], [w, "x"]]) if r.random() < rate else [w])]
        text[len(text) // 2 : len(text) // 2] = edited
        items = decontaminate.Items([(0, " ".join(item))])
        items.order(np.array([r.randrange(1000) for _ in items.seeds], np.int64))
        words = decontaminate._words([" ".join(text).encode()])[0]
        full = decontaminate.align(items.words[0], words)[0]
        if full / (2 * length) >= (0.4 if length >= 8 else 0.8):
            found += 1
            assert max((decontaminate.align(items.words[0], words[a:b])[0] for _, a, b in items.candidates(words)), default=0) == full
    assert found > 500
    every_third = " ".join("x" if k % 3 == 2 else f"w{k}" for k in range(30))
    words = decontaminate._words([every_third.encode()])[0]
    assert list(decontaminate.Items([(0, " ".join(f"w{k}" for k in range(30)))]).candidates(words))


# 10 WARC


@pytest.mark.parametrize("compress", [True, False])
def test_archives_round_trip_with_magic_inside(spark, compress):
    inner = warc_store.encode_record(99, "u", b"inner page", None, False).decode()
    rows = [(k, f"http://h/{k}", r) for k, r in enumerate(["plain", "", None, inner, "x" + inner * 3, "plain", "WARC/1.1\r\n", "ü" * 5000, inner])]
    rows += [(100 + k, "u\r\nv", f"{inner}{k}" * 20) for k in range(60)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("file", F.lit("clash")).repartition(2)
    files, path = warc_store.archive(spark, pages, compress=compress)
    got = {r["page_id"]: r for r in warc_store.read_archives(files, path, range_bytes=700 if compress else 3000).collect()}
    assert len(got) == len(rows)
    first = {}
    for k, _, html in rows:
        first.setdefault(html or "", k)
    for k, url, html in rows:
        r, data = got[k], (html or "").encode()
        assert r["payload_bytes"] == len(data) and r["record_type"] == ("response" if first[html or ""] == k else "revisit")
        assert r["refers_to"] == (None if r["record_type"] == "response" else first[html or ""])
        assert r["payload"] == (data if r["record_type"] == "response" else None)


def test_broken_chain_is_an_error(spark, tmp_path):
    good = b"".join(warc_store.encode_record(k, "u", b"page %d" % k, None, False) for k in range(5))
    (tmp_path / "a.warc").write_bytes(good[:-30])
    files = spark.createDataFrame([("a.warc", len(good) - 30, 5)], "file string, bytes bigint, records bigint")
    with pytest.raises(Exception, match="no record at"):
        warc_store.read_archives(files, f"file://{tmp_path}").count()


def test_archive_of_nothing(spark):
    pages = spark.createDataFrame([], "page_id bigint, url string, html string")
    files, path = warc_store.archive(spark, pages)
    assert warc_store.read_archives(files, path).count() == 0


def test_prose_helper():
    assert len(prose(1).split()) == 60


@pytest.mark.parametrize("compress", [True, False])
def test_long_addresses_and_repeated_pages(spark, compress):
    """Addresses beyond any header bound; of repeated rows one is the response."""
    rows = [(1, "data:" + "x" * 100_000, "a"), (2, "u", "same"), (2, "u", "same"), (2, "u", "same"), (2, "v", "same"), (3, "w", "same"), (None, "n", "null"), (4, None, "null")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    files, path = warc_store.archive(spark, pages, compress=compress)
    got = Counter((r["page_id"], r["url"], r["record_type"], r["refers_to"]) for r in warc_store.read_archives(files, path).collect())
    want = [(1, rows[0][1], "response", None), (2, "u", "response", None), (2, "u", "revisit", 2), (2, "u", "revisit", 2), (2, "v", "revisit", 2), (3, "w", "revisit", 2)]
    assert got == Counter([*want, (None, "n", "response", None), (4, "", "revisit", None)])
    all_whole = warc_store.mark_revisits(pages, least=10).collect()
    assert len(all_whole) == len(rows) and not any(r["revisit"] for r in all_whole)


def test_a_task_for_each_range(spark):
    pages = spark.createDataFrame([(k, "u", f"{k} " * 500) for k in range(300)], "page_id bigint, url string, html string").repartition(2)
    files, path = warc_store.archive(spark, pages, compress=False)
    size = files.agg(F.sum("bytes")).first()[0]
    pointers = warc_store.scan_ranges(files, path, 20_000)
    assert pointers.rdd.getNumPartitions() >= size // 20_000
    assert warc_store.read_archives(files, path, 20_000).rdd.getNumPartitions() >= size // 20_000
