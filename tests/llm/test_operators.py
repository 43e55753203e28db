"""The ten operators against brute force, on edge cases and on the smallest tables."""

import hashlib
import random
import uuid
import zlib
from collections import defaultdict
from itertools import combinations

import numpy as np
from stencilspark import _tokenizer_assets
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from stencilspark.llm import bpe, common, components, decontamination, exact_dedup, html_extraction, language, quality, queries, simhash, similar, substring_dedup, token_counts, token_output
from stencilspark.llm.common import read

LONG = " ".join(f"w{k % 977}" for k in range(30_000))
PASSAGE = " ".join(f"passage{k}" for k in range(60))


def edge_rows():
    base = "The quick brown fox jumps over the lazy dog while seven wizards box quietly in the morning rain near Paris"
    texts = [None, "", " \n\t", "a", "A", "a b", "a  b\x0bc", base, base.upper(), base, base.replace("lazy", "tired"), LONG, LONG, f"one {PASSAGE} two", f"three {PASSAGE} {PASSAGE} four", f"{PASSAGE}", "é È 日本 <|endoftext|> x", "x" * 5000, "###$$$ &&&", " ".join(["again"] * 40), " ".join(["again"] * 15), "12 kg 3,5 km"]
    rows = [(k * 3 % 23, t, "en" if k % 2 else "fr", "s", 1) for k, t in enumerate(texts)]
    return [*rows, rows[7], rows[13]]  # repeated rows


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def edge(spark):
    df = spark.createDataFrame(edge_rows(), SCHEMA)
    # further columns whose names operators use inside
    return df.selectExpr("*", "1 AS n", "'x' AS hash", "2 AS part", "3 AS component", "'y' AS fingerprint", "4 AS size", "5 AS keep_id", "'z' AS positions")


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def real(spark, sf):
    return [(r.doc_id, r.text) for r in read(spark, sf, "documents").select("doc_id", "text").collect()]


def by_rows(df, *columns):
    return sorted((tuple(r[c] for c in columns) for r in df.collect()), key=str)


# exact dedup


def brute_exact(rows):
    norm = lambda t: (t or "").translate({c: c + 32 for c in range(65, 91)})
    groups = defaultdict(list)
    for d, t in rows:
        groups[norm(t)].append(d)
    return sorted(((d, max(groups[norm(t)]), len(groups[norm(t)]), d == max(groups[norm(t)]), hashlib.sha256(norm(t).encode()).hexdigest()) for d, t in rows), key=str)


def test_exact_dedup(spark, edge, empty, real):
    names = ("doc_id", "keep_id", "group_size", "kept", "text_sha256")
    assert by_rows(exact_dedup.exact_dedup(edge), *names) == brute_exact([r[:2] for r in edge_rows()])
    assert by_rows(exact_dedup.exact_dedup(spark.createDataFrame(real, "doc_id long, text string")), *names) == brute_exact(real)
    assert exact_dedup.exact_dedup(empty).count() == 0
    assert exact_dedup.exact_dedup(spark.createDataFrame([(None, "a"), (1, "A")], SCHEMA.split(", lang")[0])).where("kept").collect()[0].doc_id == 1


# substring dedup


def brute_substring(rows, size=13):
    words = [(d, (t or "").encode().split()) for d, t in rows]
    first = {}
    for d, w in words:
        for k in range(len(w) - size + 1):
            g = tuple(w[k : k + size])
            first[g] = min(first.get(g, d), d)
    out = []
    for d, w in words:
        gone = {k + j for k in range(len(w) - size + 1) if first[tuple(w[k : k + size])] < d for j in range(size)}
        out.append((d, len(w), len(gone), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("target", [1_000_000, 40])
def test_substring_dedup(spark, edge, empty, real, target):
    names = ("doc_id", "n_words", "n_removed", "kept_sha256")
    assert by_rows(substring_dedup.substring_dedup(edge, target=target), *names) == brute_substring([r[:2] for r in edge_rows()])
    docs = spark.createDataFrame(real, "doc_id long, text string").repartition(5)
    got = substring_dedup.substring_dedup(docs, target=target * 50, with_text=True)
    assert by_rows(got, *names) == brute_substring(real)
    assert got.where("sha2(kept, 256) <> kept_sha256").count() == 0
    assert substring_dedup.substring_dedup(empty).count() == 0


def test_substring_groups():
    counts = np.zeros(1 << 18, np.int64)
    counts[[5, 300, 301, 70_000]] = [10, 500, 90, 2000]
    first, ways, groups = substring_dedup.plan_groups(counts, 100)
    assert ways[300] == 5 and ways[70_000] == 20 and ways[301] == 1
    assert (first + ways).max() <= groups and len({first[5], first[300], first[301], first[70_000]}) == 4


# simhash


def brute_print(text, size, lanes=1, distinct=False):
    words = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").encode().split()
    if not words:
        return 0
    shingles = [b" ".join(words[k : k + size]) for k in range(max(1, len(words) - size + 1))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in (set(shingles) if distinct else shingles)]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(rows, most=2):
    prints = [(d, brute_print(t, 3)) for d, t in rows]
    best = {p: min(d for d, q in prints if q == p) for _, p in prints}
    parent = {p: p for p in best}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for p, q in combinations(best, 2):
        if bin(p ^ q).count("1") <= most:
            parent[find(p)] = find(q)
    low = defaultdict(lambda: 1 << 60)
    for p, d in best.items():
        low[find(p)] = min(low[find(p)], d)
    return sorted(((d, f"{p:016x}", low[find(p)]) for d, p in prints), key=str)


def test_simhash(spark, edge, empty, real):
    names = ("doc_id", "fingerprint", "component_id")
    assert by_rows(simhash.near_duplicates(edge), *names) == brute_components([r[:2] for r in edge_rows()])
    assert by_rows(simhash.near_duplicates(spark.createDataFrame(real, "doc_id long, text string")), *names) == brute_components(real)
    assert simhash.near_duplicates(empty).count() == 0


def test_multi_index_is_complete(spark):
    rng = random.Random(3)
    centres = [rng.getrandbits(64) for _ in range(30)]
    prints = {rng.choice(centres) ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 3))) for _ in range(600)}
    prints = dict(zip(prints, range(len(prints)), strict=True))
    df = spark.createDataFrame([(p.to_bytes(8, "big"), k) for p, k in prints.items()], "fingerprint binary, node long")
    links = simhash.links(df, 2, 32, 2)
    got = {r.node: r.component for r in components.connected_components(links).collect()}
    pairs = [(a, b) for (p, a), (q, b) in combinations(prints.items(), 2) if bin(p ^ q).count("1") <= 2]
    parent = list(range(len(prints)))
    for _ in range(len(prints)):
        changed = False
        for a, b in pairs:
            low = min(parent[a], parent[b])
            changed |= parent[a] != low or parent[b] != low
            parent[a] = parent[b] = low
        if not changed:
            break
    assert [got.get(k, k) for k in range(len(prints))] == parent


def test_links_are_a_forest_in_each_task(spark):
    """A thousand fingerprints near each other: no task gives more links than it has nodes."""
    rng = random.Random(4)
    prints = {sum(1 << b for b in rng.sample(range(256), 8)) for _ in range(1000)}
    df = spark.createDataFrame([(p.to_bytes(32, "big"), k) for k, p in enumerate(prints)], "fingerprint binary, node long")
    found = simhash.links(df, 16, 16, 66, 4)
    per_task = [r["count"] for r in found.groupBy(F.spark_partition_id()).count().collect()]
    assert max(per_task) < 1000
    assert components.connected_components(found).count() == 999


def test_simhash_null_ids(spark):
    """Null doc_ids link others, and ids beyond 2**53 stay what they are."""
    texts = ["a b c d e f g h"] * 2 + [None, "", "x y z u v w"]
    ids = [None, 2**60 + 1, 2**60 + 3, None, None]
    got = simhash.near_duplicates(spark.createDataFrame(list(zip(ids, texts, strict=True)), "doc_id long, text string").repartition(1))
    assert by_rows(got, "doc_id", "component_id") == sorted([(None, 2**60 + 1), (2**60 + 1, 2**60 + 1), (2**60 + 3, 2**60 + 3), (None, 2**60 + 3), (None, None)], key=str)


def test_large_bucket_is_linked_without_all_pairs():
    rng = np.random.default_rng(1)
    fp = np.zeros((3000, 1), np.uint64)
    fp[:, 0] = np.uint64(1) << rng.integers(0, 64, 3000).astype(np.uint64)
    a, b = simhash.linked(np.zeros(3000, np.int64), fp, np.arange(3000), 2)
    assert len(a) < 3000 and len(components.forest(a, b)[0]) == 2999


def test_components(spark, empty):
    edges = [(k, k + 1) for k in range(40)] + [(100, k) for k in range(101, 160)] + [(7, 7), (200, 201), (201, 202), (202, 200)]
    got = {r.node: r.component for r in components.connected_components(spark.createDataFrame(edges, "a long, b long").repartition(6)).collect()}
    assert got == {k: 0 for k in range(1, 41)} | {k: 100 for k in range(101, 160)} | {201: 200, 202: 200}
    assert components.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_similar_documents(spark):
    rng = random.Random(5)
    vocabulary = [f"v{k}" for k in range(3000)]
    docs, expected = [], []
    for k in range(40):
        words = rng.choices(vocabulary, k=300)
        docs.append((2 * k, " ".join(words)))
        for _ in range(5):  # each changed word changes five shingles: Jaccard about 0.9
            words[rng.randrange(300)] = "changed"
        docs.append((2 * k + 1, " ".join(words).upper()))
        expected += [(2 * k, 2 * k), (2 * k + 1, 2 * k)]
    got = {(r.doc_id, r.component_id) for r in simhash.similar_documents(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert len(got & set(expected)) >= 0.95 * len(expected)
    assert all(c // 2 == d // 2 for d, c in got)


def shingle_sets(docs):
    out = {}
    for d, t in docs:
        w = (t or "").encode().lower().split()
        out[d] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))}
    return out


def brute_similar(docs, similarity=0.8):
    sets = shingle_sets(docs)
    label = {d: d for d in sets}
    pairs = [(a, b) for a, b in combinations(sets, 2) if len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= similarity]
    while any(label[a] != label[b] for a, b in pairs):
        for a, b in pairs:
            label[a] = label[b] = min(label[a], label[b])
    return sorted(label.items())


def test_similar_documents_are_not_linked_below_the_threshold(spark, empty):
    rng = random.Random(6)
    docs = []
    for k in range(40):  # 10 words that differ in the last one: 5 of 7 shingles
        words = rng.choices([f"v{j}" for j in range(3000)], k=9)
        docs += [(2 * k, " ".join([*words, "first"])), (2 * k + 1, " ".join([*words, "second"]))]
    got = simhash.similar_documents(spark.createDataFrame(docs, "doc_id long, text string"))
    assert all(r.doc_id == r.component_id for r in got.collect())
    assert simhash.similar_documents(empty).count() == 0


def test_similar_documents_near_the_threshold(spark, edge):
    rng = random.Random(7)
    vocabulary = [f"v{k}" for k in range(3000)]
    docs = []
    for k in range(150):  # each changed word changes five of 146 shingles: Jaccard from about 0.71 to 0.87
        words = rng.choices(vocabulary, k=150)
        docs.append((2 * k, " ".join(words)))
        for j in rng.sample(range(150), rng.randint(2, 5)):
            words[j] = "changed"
        docs.append((2 * k + 1, " ".join(words)))
    words = rng.choices(vocabulary, k=120)
    for k in range(300, 400):  # a chain whose ends differ
        words[k - 300] = "moved"
        docs.append((k, " ".join(words)))
    got = simhash.similar_documents(spark.createDataFrame(docs, "doc_id long, text string").repartition(3))
    assert by_rows(got, "doc_id", "component_id") == sorted(brute_similar(docs), key=str)
    rows = list({r[0]: r for r in edge_rows()}.values())
    got = simhash.similar_documents(edge.dropDuplicates(["doc_id"]))
    assert by_rows(got, "doc_id", "component_id") == sorted(brute_similar([r[:2] for r in rows]), key=str)


def changed_pairs(rng, n, length, lowest, highest):
    """Pairs of texts whose exact similarity is in the range, by changed words."""
    vocabulary = [f"v{k}" for k in range(5000)]
    docs = []
    while len(docs) < 2 * n:
        words = rng.choices(vocabulary, k=length)
        other = list(words)
        for j in rng.sample(range(length), rng.randint(1, length // 20)):
            other[j] = "changed"
        pair = [(len(docs), " ".join(words)), (len(docs) + 1, " ".join(other))]
        a, b = shingle_sets(pair).values()
        if lowest <= len(a & b) / len(a | b) < highest:
            docs += pair
    return docs


@pytest.mark.parametrize(("lowest", "highest"), [(0.8, 0.82), (0.82, 0.85), (0.85, 0.9), (0.9, 1.0)])
def test_recall_of_similar_documents(spark, lowest, highest):
    """Candidates come by fingerprints: their recall is measured in steps from the threshold on."""
    docs = [d for length in (60, 200) for d in changed_pairs(random.Random(11), 150, length, lowest, highest)]
    docs = [(k, t) for k, (_, t) in enumerate(docs)]
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert all(v // 2 == k // 2 for k, v in got.items())
    assert sum(got[k] == got[k + 1] for k in range(0, len(docs), 2)) >= 0.98 * len(docs) / 2


def test_heavy_components_are_thinned_by_hubs(spark, monkeypatch):
    """One group of near copies with some at its rim and a chain: the same components however few shingles may meet."""
    rng = random.Random(8)
    vocabulary = [f"v{k}" for k in range(3000)]
    base = rng.choices(vocabulary, k=150)
    docs = []
    for k in range(150):
        words = list(base)
        for j in rng.sample(range(150), rng.randint(0, 4)):
            words[j] = f"other{rng.randrange(50)}"
        docs.append((k, " ".join(words)))
    for k in range(150, 220):
        base[k - 150] = "moved"
        docs.append((k, " ".join(base)))
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    expected = sorted(brute_similar(docs), key=str)
    monkeypatch.setattr(similar, "HEAVY", 500)
    assert by_rows(simhash.similar_documents(df), "doc_id", "component_id") == expected


def test_similar_documents_by_row(spark):
    """Null and repeated ids, equal rows, extra columns with clashing names: one row of each component is kept."""
    text = " ".join(f"w{k}" for k in range(30))
    rows = [(1, text), (1, text.upper()), (None, text + " "), (2, "alone here is a text of its own"), (1, "another text of the same id, and its own words"), (None, None), (7, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS node", "2 AS n", "3 AS component", "4 AS row", "5 AS kept")
    got = simhash.similar_documents(df)
    assert got.count() == 7 and sorted(r.component_id for r in got.where("kept").collect()) == [1, 1, 2, 7]


# tokens


def library():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def odd_texts():
    rng = random.Random(1)
    parts = ["a", "b ", " ", "  ", "\n", "'s", "'ll", "1", "!", "é", " ", "<|endoftext|>", "日", "\t", "\x1f", "\x85", "\x00", "\U0001f600"]
    return [None, "", " ", "aaaa aaaa", "a" * 3000, " " * 200 + "x", *("".join(rng.choices(parts, k=rng.randint(0, 40))) for _ in range(400))]


def test_bpe(spark, empty, real):
    rows = [*real, *enumerate(odd_texts(), 10_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = {}
    tok = library()
    for (d, t), e in zip(rows, tok.encode_batch([t or "" for _, t in rows], add_special_tokens=False), strict=True):
        want[d] = (len(e.ids), hashlib.sha256(",".join(map(str, e.ids)).encode()).hexdigest(), hashlib.sha256(tok.decode(e.ids, skip_special_tokens=False).encode()).hexdigest())
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.bpe_round_trip(docs).collect()}
    assert got == want
    back = {r.doc_id: r.text for r in bpe.bpe_decode(bpe.bpe_encode(docs)).collect()}
    assert back == {d: t or "" for d, t in rows}
    assert bpe.bpe_encode(empty).count() == 0 and bpe.bpe_round_trip(empty).count() == 0


def test_bpe_repeated_rows_and_long_texts(spark, edge):
    tok = library()
    want = sorted((r[0], len(tok.encode(r[1] or "", add_special_tokens=False).ids)) for r in edge_rows())
    assert sorted((r.doc_id, r.n_tokens) for r in bpe.bpe_round_trip(edge).collect()) == want


def test_token_output(spark, empty, real):
    rows = [*real, *enumerate(odd_texts(), 10_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    tok, at, want = library(), 0, []
    for d, t in sorted(rows):
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 0]
        want.append((d, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    got = sorted(tuple(r[c] for c in ("doc_id", "start", "n_tokens", "ids_crc32")) for r in token_output.token_output(docs, shard_tokens=20_000).collect())
    assert got == want
    assert token_output.token_output(empty).count() == 0


def test_bpe_very_long_words():
    """A word of a megabyte goes through the queue, and queue and rounds agree."""
    rng = random.Random(2)
    encoder, tok = bpe.Encoder(bpe.vocabulary_content()), library()
    word = "".join(rng.choices("etaoinshrdlu", k=1_000_000))
    assert encoder.encode([f"a {word} b"])[0].tolist() == tok.encode(f"a {word} b", add_special_tokens=False).ids
    for text in ("".join(rng.choices("etaoin", k=700)), "a" * 501, "".join(rng.choices("日本語中文字", k=900))):
        pieces = [x.encode() for x in encoder.pattern.findall(text)]
        a, b = encoder.vocabulary.merge_words(pieces, 10), encoder.vocabulary.merge_rounds(pieces)
        assert a[0].tolist() == b[0].tolist() and a[1].tolist() == b[1].tolist()


def test_token_output_odd_rows(spark, edge):
    """Null, smallest and repeated ids, repeated rows, clashing column names; ids read back."""
    tok = library()
    rows = [(None, "no id"), (None, None), (-(2**63), "smallest id"), (5, "five"), (5, "five"), (5, "five again")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS part", "2 AS shard", "'x' AS payload", "3 AS start")
    path = f"{common.shared_dir(spark)}/odd-shards-{uuid.uuid4().hex}"
    got = token_output.token_output(df, path=path, shard_tokens=8).collect()
    ids = {t: [*tok.encode(t or "", add_special_tokens=False).ids, 0] for _, t in rows}
    assert sorted((str(r.doc_id), r.n_tokens, r.ids_crc32) for r in got) == sorted((str(d), len(ids[t]), zlib.crc32(np.array(ids[t], "<u4").tobytes())) for d, t in rows)
    spans = sorted((r.start, r.n_tokens) for r in got)
    assert all(a + n == b for (a, n), (b, _) in zip(spans, spans[1:], strict=False)) and spans[0][0] == 0
    assert sorted((str(r.doc_id), r.ids) for r in token_output.read_ids(spark, path).collect()) == sorted((str(d), ids[t]) for d, t in rows)
    assert token_output.token_output(edge).count() == len(edge_rows())


def test_known_chunks_stay_over_a_long_run():
    """Words that come back after 118 MB of other table rows are still known: the library gets no chunk twice."""
    encoder = token_output.LibraryEncoder(bpe.vocabulary_content())
    asked, encode = [], encoder.table.encode_words
    encoder.table.encode_words = lambda chunks, plain: (asked.append(len(chunks)), encode(chunks, plain))[1]
    halves = [" ".join(f"w{i}" for i in range(k, k + 350_000)) for k in (100_000, 450_000)]
    first = encoder.encode(halves[:1])[0]
    encoder.encode(halves[1:])
    asked.clear()
    assert (encoder.encode(halves[:1])[0] == first).all()
    assert not asked


def test_token_counts_of_long_words():
    vocabulary = bpe.Vocabulary(bpe.vocabulary_content())
    automaton = token_counts.LongestMatch([p for k, p in enumerate(vocabulary.bytes_of) if k not in set(vocabulary.added.values())])
    rng = random.Random(3)
    words = [" ".join(["", "".join(rng.choices("etaoinshrdlu日é", k=n))]).encode() for n in (1, 30, 399, 401, 3000)]
    assert automaton.counts(words).tolist() == automaton.counts_together(words).tolist()
    assert automaton.count_long(b"x" * 1_000_000) > 0


def test_language_of_a_large_alphabet():
    """Texts of 4,000 letters out of 20,000 are bundled in blocks; blocks give what one table gives."""
    rng = np.random.default_rng(4)
    texts = ["".join(map(chr, rng.integers(0x4E00, 0x4E00 + 20_000, 4000))) for _ in range(8)]
    whole, letters = language.Profiles(2, 128).bundle(texts)
    one = np.concatenate([language.Profiles(2, 128).bundle([t])[0] for t in texts])
    assert letters.all() and np.allclose(whole, one, atol=1e-3)


def test_grammar_round_trip():
    rng = np.random.default_rng(2)
    for ids in ([], [1], [3] * 200, [1, 2] * 99, [0, 50256] * 5, rng.integers(0, 6, 20_000), np.tile(rng.integers(0, 50_000, 70), 300)):
        ids = np.array(ids, np.uint32)
        payload = token_output.pack(ids, np.array([0]))
        shard = token_output.Shard(payload)
        assert (shard.decode() == ids).all()
        for a, b in ((0, 1), (3, 190), (150, 151), (1500, 9000)):
            assert (shard.decode(a, b) == ids[a:b]).all()
    assert len(payload) < len(ids)


def test_token_counts(spark, edge, empty):
    v = bpe.Vocabulary(bpe.vocabulary_content())
    pieces = {p for k, p in enumerate(v.bytes_of) if k not in v.added.values()}

    def greedy(word):
        count = at = 0
        while at < len(word):
            end = len(word)
            while word[at:end] not in pieces:
                end -= 1
            at, count = end, count + 1
        return count

    want = sorted((d, len((t or "").encode().split()), sum(greedy(b" " + w) for w in set((t or "").encode().split()) for _ in range((t or "").encode().split().count(w)))) for d, t, *_ in edge_rows() if t is not LONG)
    got = sorted((r.doc_id, r.n_words, r.n_tokens) for r in token_counts.token_counts(edge.where("text IS NULL OR length(text) < 100000")).collect())
    assert got == want
    assert token_counts.token_counts(empty).count() == 0


# classifiers


def test_quality(spark, edge, empty, sf):
    out = queries.op7_quality(spark, "/root/testdata/sf0.1")
    truth = read(spark, "/root/testdata/sf0.1", "labels").select("doc_id", "quality")
    rows = out.join(truth, "doc_id").where("held_out").select("quality", "predicted", "score").collect()
    good = [r for r in rows if r.quality]
    bad = [r for r in rows if not r.quality]
    pairs = np.array([r.score for r in good])[:, None] - np.array([r.score for r in bad])
    assert (pairs > 0).mean() > 0.9
    assert sum(r.predicted for r in good) > 0.97 * len(good)
    weights = quality.train(edge, spark.createDataFrame([(0, 1), (3, 0), (None, 1), (9999, 0)], "doc_id long, quality int"), bits=10)
    assert quality.score(edge, weights).where("score between 0 and 1").count() == len(edge_rows())
    assert quality.score(empty, weights).count() == 0
    none = quality.train(empty, spark.createDataFrame([], "doc_id long, quality int"), bits=10)
    assert {r.score for r in quality.score(edge, none).collect()} == {0.5}


def test_quality_reads_long_words_to_their_end():
    made = quality.Features(20)
    for a, b in (("x" * 300, "x" * 299 + "y"), ("a1" * 20, "a1" * 20 + "-")):
        columns, counts = made.of([a.encode(), b.encode()])
        assert counts.tolist() == [4, 4] and (columns[:4] != columns[4:]).any()
    of = lambda w: made.of([w.encode()])[0][1]  # the shape's column
    assert of("a1" * 20) != of("a1" * 19)


def test_language(spark, edge, empty):
    out = queries.op8_language_id(spark, "/root/testdata/sf0.1")
    truth = read(spark, "/root/testdata/sf0.1", "documents").select("doc_id", "lang")
    right, n = out.join(truth, "doc_id").where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*")).first()
    assert right > 0.97 and n > 1000
    model = language.train(edge)
    got = {r.doc_id: r for r in language.predict(edge, model).collect()}
    assert got[0].lang_pred == "und" and got[0].score == 0
    assert all(0 <= r.score <= 1 for r in got.values())
    assert language.predict(empty, model).count() == 0
    assert {r.lang_pred for r in language.predict(edge, language.train(empty)).collect()} == {"und"}


def test_language_bundles_by_hand():
    p = language.Profiles(3, 256)
    vectors, letters = p.bundle(["Abc  ab1", "", "é"])
    letter = lambda c: language.letter_vectors(np.array([ord(c)]), 256)[0].astype(int)
    want = np.zeros(256, int)
    chars = "abc ab "
    for k in range(len(chars) - 2):
        want += np.roll(letter(chars[k]), 2) * np.roll(letter(chars[k + 1]), 1) * letter(chars[k + 2])
    assert (vectors[0] == want).all() and letters.tolist() == [True, False, True]


# pages


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{margin:0}</style><script>var t="</p>";</script></head><body>
<header class="top"><h1>Site name</h1></header><nav><ul><li><a href="/a">Home</a><li><a href=/b>News</a></ul></nav><div class="cookie-notice">We use cookies.</div>
<div class="ad">Buy now!</div><article><h1>A &amp; B</h1><p>First  para&shy;graph<br>with <b>bold</b> words &copy; 1 < 2.<p>Second one.<div class="share">Share this</div>
<form><input name=q><button>Go</button></form><p>Third&nbsp;here.</p><!-- <p>hidden</p> --><section id="comments"><p>Nice post!</p></section></article>
<aside><p>Related</p></aside><footer>&copy; me</footer></body></html>"""


def test_html(spark, empty):
    assert html_extraction.main_text(PAGE) == "A & B First para\xadgraph with bold words © 1 < 2. Second one. Third here."
    rows = [(1, "u", None), (2, "u", ""), (3, "u", PAGE), (3, "u", PAGE), (4, None, "<p>cut <b"), (5, "u", "<article><p>one<p>two &am"), (6, "u", "just text"), (7, "u", "<div>" * 3000 + "deep"), (8, "u", "<article>" + "<p>word here. </p>" * 3000)]
    got = {r.page_id: r for r in html_extraction.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1].text == got[2].text == "" and got[1].n_chars == 0
    assert got[5].text == "one two &am" and got[7].text == "deep" and got[6].text == "just text"
    assert got[8].n_chars == 3000 * 11 - 1
    assert html_extraction.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_the_cut_decides_weak_blocks(spark):
    """Linked or one-word lines of an article stay with it, a long line among links goes with them; their own log-odds say otherwise."""
    article = "<article><p>A first paragraph of the article, with words enough.</p><p><a href='/a'>Linked</a></p><p>A second paragraph of the article, with words enough.</p><p>Mnemonics</p></article>"
    b = html_extraction.Blocks(f"<nav><a href='/x'>x</a></nav>{article}<footer>end</footer>")
    source, sink = html_extraction.costs(b)
    assert [a > z for a, z in zip(source, sink, strict=True)] == [False, True, False, True, False, False]
    assert html_extraction.labels(b) == [False, True, True, True, True, False] and html_extraction.decided_by_cut(b) == 2
    assert html_extraction.labels(b, 0, 0) == [a > z for a, z in zip(source, sink, strict=True)]  # without edges the signs decide
    links = "".join(f"<li><a href='/{k}'>go to {k}</a></li>" for k in range(6))
    b = html_extraction.Blocks(f"<div><ul>{links}<li>a line of some words among links</li>{links}</ul></div>")
    source, sink = html_extraction.costs(b)
    assert source[6] > sink[6] and not any(html_extraction.labels(b))


def test_html_odd_rows(spark):
    """Clashing column names, null ids; nested and stray markup in time that grows with its length."""
    rows = [(None, "u", "<article><p>one two three.</p></article>"), (1, None, "<div>" * 50_000 + "</b>" * 50_000 + "deep"), (1, "u", "<b>" * 30_000 + "<p>x" * 30_000)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 AS text", "2 AS n_chars", "3 AS n_blocks")
    got = {(r.page_id, r.url): r.text for r in html_extraction.extract(df).collect()}
    assert got[None, "u"] == "one two three." and got[1, None] == "deep" and len(got) == 3


def test_html_pages(spark, sf):
    import re
    from html import unescape

    for r in html_extraction.extract(read(spark, sf, "pages")).join(read(spark, sf, "pages"), "page_id").collect():
        article = re.search(r"<article>(.*?)(</article|\Z)", r.html, re.S)[1]
        article = re.sub(r"<[^>]*\Z", "", article)
        parts = re.split(r"</?(?:p|h1|br|article)[^>]*>", article)
        want = " ".join(x for x in (re.sub(r"\s+", " ", unescape(re.sub(r"<[^>]*>", "", p))).strip() for p in parts) if x)
        assert r.text == want


def test_minimum_cut_is_minimal():
    rng = random.Random(4)
    for _ in range(200):
        n = rng.randint(1, 7)
        source, sink = [rng.choice([0, rng.random() * 3]) for _ in range(n)], [rng.random() * 3 for _ in range(n)]
        edges = [(u, v, rng.random()) for u, v in combinations(range(n), 2) if rng.random() < 0.5]
        flow = html_extraction.Flow(source, sink)
        for u, v, c in edges:
            flow.join(u, v, c)
        price = lambda side: sum(b if s else a for a, b, s in zip(source, sink, side, strict=True)) + sum(c for u, v, c in edges if side[u] != side[v])  # noqa: B023, E731
        best = min(price([k >> j & 1 for j in range(n)]) for k in range(1 << n))
        assert abs(price(flow.run()) - best) < 1e-6


# decontamination


ITEMS = [
    (1, "Tom has 5 apples and buys 7 more at the market , so how many apples does Tom have after he eats 5 of them ?"),
    (2, "The committee agreed that every proposal would be reviewed again before the next meeting took place in spring"),
    (3, "one two three four five six"),
    (4, None),
    (5, ""),
]
SWAPPED = "Ann has 9 apples and buys 4 more at the market, so how many apples does Ann have after he eats 9 of them?"
INCONSISTENT = "Ann has 9 apples and buys 4 more at the market, so how many apples does Bob have after he eats 4 of them?"


def test_decontamination(spark, empty, sf):
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    filler = "this text is about something else entirely and it goes on for a while without any question"
    texts = [f"{filler} {SWAPPED} {filler}", f"{filler} {INCONSISTENT} {filler}", f"{filler}\n{ITEMS[1][1]}\n{filler}", filler, None, "", "zero one two three four five six seven", ITEMS[0][1].upper()]
    docs = spark.createDataFrame([*enumerate(texts), (2, texts[2])], "doc_id long, text string").selectExpr("*", "1 AS hash", "2 AS size", "3 AS item_id")
    got = {r.doc_id: (r.contaminated, r.item_ids, r.verbatim) for r in decontamination.decontaminate(docs, items).collect()}
    assert got[0] == (True, [1], False) and got[2] == (True, [2], True) and got[6] == (True, [3], True)
    assert not got[1][0] and not got[3][0] and not got[4][0] and not got[5][0]
    assert decontamination.decontaminate(docs, items).count() == 9
    assert decontamination.decontaminate(empty, items).count() == 0
    assert decontamination.decontaminate(docs, items.limit(0)).where("contaminated").count() == 0


def contaminated(spark, items, texts):
    items = spark.createDataFrame([*enumerate(items)], "item_id long, text string")
    docs = spark.createDataFrame([*enumerate(texts)], "doc_id long, text string")
    return [(r.contaminated, r.verbatim) for r in decontamination.decontaminate(docs, items).orderBy("doc_id").collect()]


def test_verbatim_copies_in_any_case(spark):
    filler = "this text is about something else entirely and it goes on for a while"
    copies = [f"{filler} {t} {filler}" for _, i in ITEMS[:3] for t in (i.upper(), i.lower(), i.title())]
    assert contaminated(spark, [i for _, i in ITEMS], copies) == [(True, True)] * 9


def test_edited_slots_leave_other_windows(spark):
    item = ITEMS[0][1]
    once = item.replace("5 of them", "4 of them")
    assert contaminated(spark, [item], [once]) == [(True, True)]
    # no window is verbatim; the first run is consistent, the second one has two values for a name
    runs = "Tom and his dog ran over the hill to see Mary in her house but then it rained a lot so Tom and also Tom went back with the cat and her kitten in a box"
    copy = runs.replace("Tom and his", "Bob and his").replace("Mary", "Jane").replace("it rained", "it poured").replace("so Tom and also Tom", "so Ann and also Joe")
    assert contaminated(spark, [runs], [copy])[0][0]


def test_short_and_number_heavy_items(spark):
    short = "What is 17 plus 25 minus 4?"
    heavy = "Add 1 2 3 4 5 6 7 8 9 10 and 11 then take 12 13 14 15 16 17 18 19 from it"
    swapped = "so Add 21 22 23 24 25 26 27 28 29 30 and 31 then take 32 33 34 35 36 37 38 39 from it"
    texts = ["so what now: What is 31 plus 52 minus 8? Good.", "What is 31 plus 52 times 8?", swapped, swapped.replace("from it", "from that"), swapped.replace("22", "21")]
    assert contaminated(spark, [short, heavy], texts) == [(True, False), (False, False), (True, False), (False, False), (False, False)]


def test_planted_benchmark_passages(spark):
    sf = "/root/testdata/sf0.01"
    items = [r.text for r in read(spark, sf, "benchmark").collect()]
    docs = {r.doc_id: r.text for r in read(spark, sf, "documents").collect()}
    planted = {d for d, t in docs.items() if any(i in t for i in items)}
    got = {r.doc_id for r in queries.op1_decontamination(spark, sf).where("contaminated").collect()}
    assert planted <= got and len(got - planted) <= 0.02 * len(docs)


def brute_tokens(text):
    """(lower-cased token, kind) of a text: 0 plain, 1 number, 2 name, 3 unit after a number."""
    out = []
    for t in decontamination._TOKEN.findall(text or ""):
        low = t.lower()
        kind = 1 if t[0].isdigit() else 2 if t[0] != low[0] else 0
        out.append((low, 3 if low in decontamination.UNITS and out and out[-1][1] == 1 else kind))
    return out


def brute_contaminated(docs, items, size=13, least=5):
    """Contaminated documents by comparing all windows as sequences; slots are judged along runs of windows."""
    enough = lambda n: -(-least * n // size)
    plain = lambda w: sum(k == 0 for _, k in w)
    template = lambda w: [low if k == 0 else k for low, k in w]
    one_to_one = lambda pairs: len({a for a, _ in pairs}) == len({b for _, b in pairs}) == len(pairs)
    found = set()
    for d, text in docs:
        words = brute_tokens(text)
        for item, question in items:
            tokens = brute_tokens(question)
            n = min(size, len(tokens))
            if not n:
                continue
            by_shift = defaultdict(dict)
            few = False
            for i in range(len(tokens) - n + 1):
                w = tokens[i : i + n]
                is_few = plain(w) < enough(n)
                if is_few and plain(tokens) < enough(n):
                    is_few = None  # says nothing as a template
                few |= bool(is_few)
                for j in range(len(words) - n + 1):
                    v = words[j : j + n]
                    if [x for x, _ in v] == [x for x, _ in w]:
                        found.add((d, item))
                    if is_few is not None and template(v) == template(w):
                        by_shift[j - i][i] = (is_few, {(a, b) for (a, k), (b, _) in zip(w, v, strict=True) if k})
            for at in by_shift.values():
                run: set = set()
                before = None
                for i in sorted(k for k, (is_few, _) in at.items() if not is_few):
                    if before is not None and i != before + 1:
                        run = set()
                    run = run | at[i][1]
                    before = i
                    if i + 1 not in at or at[i + 1][0]:
                        if one_to_one(run):
                            found.add((d, item))
                if few and len(at) == len(tokens) - n + 1 and one_to_one(set().union(*(p for _, p in at.values()))):
                    found.add((d, item))
    return found


def test_decontamination_against_brute_force(spark):
    rng = random.Random(21)
    names, units = ["Tom", "Ann", "Bob", "Eve"], ["kg", "km", "hours"]
    plain = [f"word{chr(97 + k)}" for k in range(12)]
    part = lambda: rng.choice([*plain, *plain, *plain, rng.choice(names), str(rng.randint(2, 9)), f"{rng.randint(2, 9)} {rng.choice(units)}"])
    items = [(k, " ".join(part() for _ in range(rng.choice([6, 10, 13, 16, 22])))) for k in range(14)] + [(90, None), (91, "4 5 6 7")]
    docs = []
    for k in range(120):
        words = (rng.choice(items)[1] or "x").split()
        swap = {w: rng.choice(names) if w in names else str(rng.randint(2, 9)) for w in words if w in names or w.isdigit()} if rng.random() < 0.7 else {}
        words = [swap.get(w, w) for w in words]
        if rng.random() < 0.4:  # one word, name or number of the copy is edited
            words[rng.randrange(len(words))] = part().split()[0]
        if rng.random() < 0.2:
            words = [w.upper() for w in words]
        docs.append((k, " ".join([*(part() for _ in range(rng.randint(0, 6))), *words, *(part() for _ in range(rng.randint(0, 6)))])))
    expected = brute_contaminated(docs, items)
    assert 20 < len({d for d, _ in expected}) < 115
    out = decontamination.decontaminate(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r.doc_id, i) for r in out.collect() for i in r.item_ids} == expected


def test_scores_against_brute_force(spark, edge, real):
    """Scores summed n-gram by n-gram in plain Python."""
    weights = np.random.default_rng(5).normal(size=(1 << 12) + 1).astype(np.float32)
    mask = (1 << 64) - 1

    def mix(h):
        h ^= h >> 33
        h = h * 0xFF51AFD7ED558CCD & mask
        h ^= h >> 33
        h = h * 0xC4CEB9FE1A85EC53 & mask
        return h ^ h >> 33

    def score(text):
        words = (text or "").encode().split()
        found = []
        for make in (lambda w: xxhash.xxh64_intdigest(w.lower(), 1), lambda w: xxhash.xxh64_intdigest(quality.shape(w), 2)):
            h = [make(w) for w in words]
            found += [mix(x) >> 52 for x in h]
            found += [(mix((h[k] * 3 + h[k + 1] * 0x9E3779B97F4A7C15) & mask) if k + 1 < len(h) else 5) >> 52 for k in range(len(h))]
        z = sum(float(weights[k]) for k in found) * 20 / max(1, len(found)) + float(weights[-1])
        return 1 / (1 + np.exp(-z))

    for df, rows in ((edge, [r[:2] for r in edge_rows()]), (spark.createDataFrame(real, "doc_id long, text string"), real)):
        expected = sorted((d, round(score(t), 9)) for d, t in rows)
        assert sorted((r.doc_id, round(r.score, 9)) for r in quality.score(df, weights).collect()) == expected

