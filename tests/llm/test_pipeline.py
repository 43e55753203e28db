"""The pipeline's stages: each keeps whole rows, and its decisions take effect."""

import corpus_pipeline
from pyspark.sql import functions as F
from stencilspark.llm import quality
from stencilspark.llm.common import read

SF = "/root/testdata/sf0.01"


def test_pipeline(spark):
    docs = read(spark, SF, "documents")
    before = docs
    items = [r.text for r in read(spark, SF, "benchmark").collect()]
    for name, stage in corpus_pipeline.STAGES:
        after = stage(spark, before, SF).cache()
        if name != "encode":
            assert after.columns == docs.columns
            assert after.join(before, "doc_id", "left_anti").count() == 0
        if name == "quality":
            bad = read(spark, SF, "labels").where("quality = 0").join(after, "doc_id").count()
            good = read(spark, SF, "labels").where("quality = 1")
            assert bad < 0.25 * read(spark, SF, "labels").where("quality = 0").count()
            assert good.join(after, "doc_id").count() > 0.97 * good.count()
        if name == "exact_dedup":
            assert after.select(F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).distinct().count() == after.count()
        if name == "near_dedup":
            assert 0.8 * before.count() < after.count() < before.count()
        if name == "decontamination":
            assert not [r for r in after.collect() if any(i in r.text for i in items)]
        if name == "encode":
            assert after.count() == before.count()
        before = after


def test_pipeline_on_an_empty_table(spark):
    docs = read(spark, SF, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
        assert docs.count() == 0


def odd(spark):
    """Repeated and null ids, equal rows, null and empty texts, an extra column."""
    rows = [(1, "alpha beta"), (2, "ALPHA beta"), (1, "another text that nobody else has"), (1, "another text that nobody else has"), (None, None), (3, ""), (None, "a text without an id"), (4, " ".join(f"w{k}" for k in range(20000)))]
    return spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "'en' AS lang", "1 AS row", "'x' AS component")


def test_stages_decide_by_row(spark):
    docs = odd(spark)
    kept = lambda stage: sorted(((r.doc_id, r.text) for r in stage(spark, docs, SF).collect()), key=str)
    long = (4, " ".join(f"w{k}" for k in range(20000)))
    exact = kept(corpus_pipeline.without_exact_copies)
    assert exact == sorted([(2, "ALPHA beta"), (1, "another text that nobody else has"), (3, ""), (None, "a text without an id"), long], key=str)
    near = kept(corpus_pipeline.without_near_copies)
    assert near == sorted([(1, "alpha beta"), (1, "another text that nobody else has"), (3, ""), (None, "a text without an id"), long], key=str)
    assert len(kept(corpus_pipeline.without_benchmark)) == docs.count()
    assert corpus_pipeline.encoded(spark, docs, SF).count() == docs.count()
    assert corpus_pipeline.good_quality(spark, docs, SF).columns == docs.columns


def test_benchmark_stage_leaves_other_rows_of_an_id(spark):
    item = read(spark, SF, "benchmark").first().text
    docs = spark.createDataFrame([(1, f"before it {item} after it"), (1, "a clean text of the same id"), (None, item)], "doc_id long, text string")
    assert [r.text for r in corpus_pipeline.without_benchmark(spark, docs, SF).collect()] == ["a clean text of the same id"]


def test_quality_stage_keeps_what_the_scores_say(spark):
    docs = read(spark, SF, "documents")
    labels = read(spark, SF, "labels").where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) != 1)
    scores = quality.score(docs, quality.train(docs, labels))
    good = {r.doc_id for r in scores.where("score >= 0.5").collect()}
    assert {r.doc_id for r in corpus_pipeline.good_quality(spark, docs, SF).collect()} == good


def test_stages_against_brute_force(spark):
    """Exact and near copies, and ids, of whole tables by plain Python."""
    from stencilspark import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = read(spark, SF, "documents")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    norm = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    last = {}
    for d, t in rows:
        last[norm(t)] = max(d, last.get(norm(t), d))
    assert {r.doc_id for r in corpus_pipeline.without_exact_copies(spark, docs, SF).collect()} == set(last.values())

    sets = {}
    for d, t in rows:
        w = norm(t).encode().split()
        sets[d] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))}
    holders = {}
    for d, s in sets.items():
        for x in s:
            holders.setdefault(x, []).append(d)
    label = {d: d for d in sets}
    links = set()
    for d, s in sets.items():
        for e in {e for x in s for e in holders[x] if e < d}:
            if len(s & sets[e]) / len(s | sets[e]) >= 0.8:
                links.add((d, e))
    while any(label[a] != label[b] for a, b in links):
        for a, b in links:
            label[a] = label[b] = min(label[a], label[b])
    assert {r.doc_id for r in corpus_pipeline.without_near_copies(spark, docs, SF).collect()} == {d for d, c in label.items() if d == c}

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    expected = {d: tok.encode(t or "", add_special_tokens=False).ids for d, t in rows}
    assert {r.doc_id: r.ids for r in corpus_pipeline.encoded(spark, docs, SF).collect()} == expected
