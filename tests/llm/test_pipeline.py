from collections import Counter

from conftest_llm import prose
from test_operators import _components_brute, _measures

import corpus_pipeline
from series_speech.llm import decontaminate, quality_rules, queries


def _kept_by_rules(text):
    """All rules in plain Python."""
    t = text or ""
    w = [x.decode() for x in t.encode().split()]
    lines = [x for x in t.split("\n") if x.encode().split()]
    n, chars, symbols, dup, repeated = _measures(t)
    strip = lambda x, side: getattr(x, side)(" ")
    m = {
        "n_words": n, "word_chars": chars, "n_symbols": symbols, "n_dup_lines": dup, "n_lines": len(lines),
        "n_stop_words": sum(x.lower() in quality_rules.STOP_WORDS for x in w),
        "n_caps_words": sum(len(x) > 1 and x.upper() == x != x.lower() for x in w),
        "n_bullet_lines": sum(strip(x, "lstrip").startswith(("- ", "* ", "•")) for x in lines),
        "n_ellipsis_lines": sum(strip(x, "rstrip").endswith(("...", "…")) for x in lines),
    }
    if n < 50 or 100 * repeated > 50 * n:
        return False
    for r in quality_rules.RULES:
        over, under = m[r.over], m[r.under]
        if under and ((r.least is not None and over < r.least * under) or (r.most is not None and over > r.most * under)):
            return False
    return True


def _holds_an_item(text, items):
    """Alignment of the whole text with every whole item."""
    words = decontaminate._words([text.encode()])[0]
    score = lambda item: decontaminate.align(item, words)[0] / (decontaminate.MATCH * len(item))
    return any(len(i) and score(i) >= decontaminate._share(len(i), decontaminate.THRESHOLD) for i in items)


def _targets(totals, weights, epochs):
    """Water-filling by bisection of the level."""
    need, low, high = sum(totals.values()), 0.0, 1e12
    at = lambda level: {k: min(epochs * n, level * weights[k]) for k, n in totals.items()}
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if sum(at(mid).values()) < need else (low, mid)
    return at(high)


def test_stages_against_brute_force(spark, small):
    """All stages over a small table: what is dropped, taken and placed."""
    raw = {r["doc_id"]: r for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    good = [(d, r["text"]) for d, r in raw.items() if _kept_by_rules(r["text"])]
    first = {d for d, (_, c) in _components_brute(good).items() if c == d}
    items = decontaminate._words([(r["text"] or "").encode() for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()])
    clean = {d for d in first if not _holds_an_item(raw[d]["text"], items)}
    docs = spark.read.parquet(f"{small}/documents.parquet")
    for (_, stage), want in zip(corpus_pipeline.STAGES, ({d for d, _ in good}, first, clean), strict=False):
        docs = stage(spark, docs, small)
        assert sorted(r["doc_id"] for r in docs.select("doc_id").collect()) == sorted(want)
    out = corpus_pipeline.run(spark, small).collect()
    taken = Counter(r["doc_id"] for r in out)
    sizes = {d: _measures(raw[d]["text"])[0] for d in clean}
    totals = Counter()
    for d in clean:
        totals[raw[d]["source"]] += sizes[d]
    sources = sorted(totals, key=lambda x: (x is None, x or ""))
    weights = {k: queries.WEIGHTS[i % len(queries.WEIGHTS)] for i, k in enumerate(sources)}
    targets = _targets(totals, weights, queries.MAX_EPOCHS)
    assert set(taken) <= clean
    for k in sources:
        own = [d for d in clean if raw[d]["source"] == k]
        whole = int(targets[k] / totals[k] + 1e-9)
        assert {taken[d] for d in own} <= {whole, whole + 1} and max(taken[d] for d in own) <= queries.MAX_EPOCHS
        assert abs(sum(sizes[d] * taken[d] for d in own) - targets[k]) <= max(sizes[d] for d in own) / 2 + 1
    slots = {}
    for r in out:
        slots.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in slots.values()) and set(slots) <= set(range(queries.SHARDS))


def test_empty_corpus(spark, tmp_path, small):
    spark.read.parquet(f"{small}/documents.parquet").limit(0).write.parquet(f"file://{tmp_path}/documents.parquet")
    spark.read.parquet(f"{small}/benchmark.parquet").write.parquet(f"file://{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, f"file://{tmp_path}").count() == 0


def test_stages_keep_the_columns(spark, odd_docs, small):
    docs = odd_docs.drop("size", "shard")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, small)
        assert docs.columns == ["doc_id", "text", "source"]
    last = corpus_pipeline.STAGES[-1][1](spark, docs, small)
    assert {"shard", "slot"} <= set(last.columns) and prose(1) in {r["text"] for r in last.collect()}
