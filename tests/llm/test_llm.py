"""Training-data operators against brute force."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from deltaq.llm import bpe, flat_graph, kd_shards, order_minhash, pii, quality, suffix_dedup


def test_suffix_array_and_prefixes():
    rng = random.Random(1)
    for _ in range(150):
        s = [rng.randint(1, 3) for _ in range(rng.randint(0, 60))] + [0]
        sa = suffix_dedup.suffix_array(s, 4)
        assert sa == sorted(range(len(s)), key=lambda i: s[i:])


def brute(docs):
    first, out = {}, {}
    for d, t in docs:
        b = (t or "").encode()
        for i in range(len(b) - 49):
            w = b[i : i + 50]
            first[w] = min(first.get(w, d), d)
    for d, t in docs:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 49):
            if first[b[i : i + 50]] < d:
                gone[i : i + 50] = b"\1" * 50
        out[d] = (len(b), sum(gone))
    return out


def test_suffix_dedup(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abé") for _ in range(4))
    shared = " ".join(word() for _ in range(30))
    docs = [(i, " ".join(word() for _ in range(rng.randint(0, 20))) + shared[rng.randint(0, 20) : rng.randint(60, 120)]) for i in range(20)]
    docs += [(20, None), (21, ""), (22, "a" * 400), (23, "a" * 90), (24, docs[3][1])]
    got = {r.doc_id: (r.n_bytes, r.n_removed) for r in suffix_dedup.digests(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == brute(docs)


def test_suffix_dedup_empty(spark):
    assert suffix_dedup.digests(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_edit_distance():
    rng = np.random.RandomState(4)

    def plain(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    for _ in range(200):
        a, b = (rng.randint(5, 9, rng.randint(0, 25)).astype(np.uint64) for _ in range(2))
        d = plain(a.tolist(), b.tolist())
        assert order_minhash.edit_distance(a, b, 30) == d
        assert order_minhash.edit_distance(a, b, d) == d
        assert d == 0 or order_minhash.edit_distance(a, b, d - 1) is None


def test_near_copies(spark):
    rng = random.Random(6)
    base = [f"w{rng.randint(0, 5000)}" for _ in range(200)]
    near = base[:50] + ["changed"] + base[51:]
    other = [f"w{rng.randint(0, 5000)}" for _ in range(200)]
    rows = [(1, " ".join(base)), (2, " ".join(near)), (3, " ".join(other)), (4, " ".join(base)), (5, None), (6, ""), (7, "a b")]
    got = {r.doc_id: r.class_id for r in order_minhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 1, 5: 5, 6: 5, 7: 7}


def edited(rng, words, share):
    """The words with a share of them replaced, at scattered places."""
    out = list(words)
    for i in rng.sample(range(len(out)), int(share * len(out))):
        out[i] = f"e{rng.randint(0, 10**9)}"
    return out


def text_ids(words):
    return order_minhash.word_ids(" ".join(words)).astype(np.uint32)


def test_all_pairs_of_a_bucket_are_linked_or_compared(spark):
    rng = random.Random(13)
    base = [f"w{rng.randint(0, 5000)}" for _ in range(200)]
    texts = [edited(rng, base, rng.uniform(0.05, 0.14)) for _ in range(150)]
    ids = [text_ids(t) for t in texts]
    held: dict = {}
    for d, t in enumerate(texts):
        for i, key in enumerate(order_minhash.sketches(order_minhash.word_ids(" ".join(t)))):
            held.setdefault((i, key), []).append(d)
    pairs = {(a, b) for m in held.values() for a in m for b in m if a < b}
    least = list(range(len(texts)))
    for a, b in sorted(pairs):
        if least[a] != least[b] and order_minhash.alike(ids[a], ids[b]):
            low, high = sorted((least[a], least[b]))
            least = [low if x == high else x for x in least]
    rows = [(d, " ".join(t)) for d, t in enumerate(texts)]
    got = {r.doc_id: r.class_id for r in order_minhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == dict(enumerate(least))


def test_pairs_near_the_threshold_share_a_bucket():
    rng = random.Random(14)
    alike = shared = 0
    for i in range(200):
        base = [f"w{rng.randint(0, 5000)}" for _ in range(200)]
        near = edited(rng, base, 0.1 + 0.1 * i / 199)
        if order_minhash.edit_distance(text_ids(base), text_ids(near), 40) is not None:
            alike += 1
            a, b = (order_minhash.sketches(order_minhash.word_ids(" ".join(t))) for t in (base, near))
            shared += any(x == y for x, y in zip(a, b))
    assert alike == 200 and shared >= 0.98 * alike


def test_graph_search_recall():
    rng = np.random.RandomState(8)
    x = rng.randn(300, 16)
    x = np.concatenate([x, x + 0.1 * rng.randn(300, 16)])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    graph, medoid = flat_graph.build(x)
    want = {(i, j) for i, j in zip(*np.nonzero(x @ x.T >= 0.9))}
    got = {(i, int(j)) for i in range(len(x)) for j in flat_graph.search(x, graph, medoid, x[i], 0.9)}
    assert got <= want | {(i, i) for i in range(len(x))}
    assert len(got & want) / len(want) >= 0.9


def test_vectors_that_link_with_nothing(spark):
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.01]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [0.0, 1.0]), (7, [1.0, 0.0])]
    got = {r.vec_id: (r.n_links, r.component_id) for r in flat_graph.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    assert got == {1: (2, 1), 2: (2, 1), 3: (0, 3), 4: (0, 4), 5: (0, 5), 6: (0, 6), 7: (2, 1)}


def hot_vectors(n=1500, dim=32):
    """A third in one tight cluster, a third scattered, and a near copy of each of these."""
    rng = np.random.RandomState(12)
    unit = lambda x: x / np.linalg.norm(x, axis=1, keepdims=True)
    hot = unit(unit(rng.randn(1, dim)) + 0.27 * unit(rng.randn(n // 3, dim)))
    apart = unit(rng.randn(n // 3, dim))
    x = np.concatenate([hot, apart, unit(apart + 0.4 * unit(rng.randn(n // 3, dim)))]).astype(np.float32)
    return x, unit(x.astype(np.float64))


def test_links_of_a_hot_cluster_with_many_centres(spark, monkeypatch):
    monkeypatch.setattr(flat_graph, "SHARD", 30)
    monkeypatch.setattr(flat_graph, "PART", 45)
    x, u = hot_vectors()
    want = (u @ u.T >= 0.9) & ~np.eye(len(u), dtype=bool)
    assert want[:500, :500].mean() > 0.9 and want[500:1000, 1000:].sum() > 400
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = flat_graph.near_vectors(rows).toPandas().sort_values("vec_id")
    assert got.n_links.tolist() == want.sum(axis=1).tolist()
    least = np.arange(len(u))
    while True:
        low = np.minimum(least, np.where(want, least[None, :], len(u)).min(axis=1))
        if (low == least).all():
            break
        least = low
    assert got.component_id.tolist() == least.tolist()


def test_audit_counts_what_links_miss(spark):
    x, u = hot_vectors(300)
    rows = [(i, v.tolist(), 1) for i, v in enumerate(u)]
    nodes = spark.createDataFrame(rows, "node long, v array<double>, copies long")
    pairs = [(i, j) for i, j in zip(*(p.tolist() for p in np.nonzero(u @ u.T >= 0.9))) if i < j]
    frame = lambda some: spark.createDataFrame(some, "a long, b long")
    n = 2 * len(pairs)
    assert flat_graph.audit(frame(pairs), nodes) == (n, n, 0)
    there, found, short = flat_graph.audit(frame(pairs[::2]), nodes)
    assert (there, found) == (n, 2 * len(pairs[::2])) and short > 100


@pytest.mark.parametrize("text,want", [("mail a.b@c.org now", "email:5:14"), ("host 10.0.0.256 x 10.0.0.1", "ip:18:26"), ("é +44 20 7946 0958", "phone:2:18"), ("4111 1111 1111 1111", "card:0:19"), (None, ""), ("", "")])
def test_base_spans(spark, text, want):
    row = pii.find(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert row.spans == want


@pytest.mark.parametrize("kind,word,seeds,unseen", [
    ("phone", "dial ", [f"+1 ({i:03d}) 555-{7000 + i}" for i in range(9)], "(017) 555-7713 22"),
    ("card", "charge ", ["4111 1111 1111 1111", "4012 8888 8888 1881", "5555 5555 5555 4444", "5105 1051 0510 5100", "6011 1111 1111 1117", "4222 2222 2222 2220"], "4111 1111 1111 1112"),
    ("email", "write ", [f"user{i}@mail.org" for i in range(9)], "u" * 30 + "9" * 45 + "@intern"),
    ("ip", "host=", [f"10.0.0.{i}" for i in range(10, 19)], "10.0.0.300"),
])
def test_unseen_identifiers_are_found_whole_after_a_learnt_context(spark, kind, word, seeds, unseen):
    texts = [f"please {word}{x}, thanks" for x in [*seeds, unseen]]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    at = texts[-1].index(unseen)
    got = {r.doc_id: r.spans for r in pii.find(rows).collect()}
    assert got[len(seeds)] == f"{kind}:{at}:{at + len(unseen)}"
    assert all(got[i] == f"{kind}:{at}:{at + len(x)}" for i, x in enumerate(seeds))
    hidden = {r.doc_id: r.text for r in pii.redact(rows).collect()}
    assert hidden[len(seeds)] == f"please {word}[{kind.upper()}], thanks"


def test_shards(spark):
    rng = random.Random(9)
    texts = [None, "", *("".join(rng.choice("ab ") for _ in range(rng.randint(1, 400))) for _ in range(300))]
    docs = [(i, t, rng.choice(["en", None, "de"]), "s") for i, t in enumerate(texts)] + [(i, "copy " * 9, "en", None) for i in range(1000, 1200)]
    got = kd_shards.shard_documents(spark.createDataFrame(docs, "doc_id long, text string, lang string, source string"), 8).toPandas()
    assert sorted(got.doc_id) == sorted(d[0] for d in docs)
    assert dict(zip(got.doc_id, got["size"])) == {d[0]: len(d[1] or "") + 8 for d in docs}
    assert dict(zip(got.doc_id, got.text_crc32)) == {d[0]: zlib.crc32((d[1] or "").encode()) for d in docs}
    sums = got.groupby("shard")["size"].sum()
    assert len(sums) == 8 and sums.max() - sums.min() < 1000
    assert all(sorted(slots) == list(range(len(slots))) for _, slots in got.groupby("shard").slot)


def test_shards_of_nothing(spark):
    assert kd_shards.shard_documents(spark.createDataFrame([], "doc_id long, text string, lang string, source string")).count() == 0


def test_quality_measures():
    rng = random.Random(10)
    texts = ["", " \n\t", "a" * 70, "x y " * 40] + ["".join(rng.choice(["a ", "b ", "É\n", " ", "#", "|\n\n", "c\x0b"]) for _ in range(rng.randint(0, 90))) for _ in range(300)]
    for t in texts:
        words = re.findall(quality.WORD, t)
        windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
        twice = {i + j for i, w in enumerate(windows) if windows.count(w) > 1 for j in range(8)}
        lines = t.split("\n")
        dup = sum(1 for i, x in enumerate(lines) if re.search(quality.WORD, x) and x in lines[:i])
        assert quality.measure(t)[:5] == (len(words), sum(map(len, words)), sum(t.count(c) for c in "#*$%&|<>"), dup, len(twice)), t


@pytest.mark.parametrize("chunk,overlap", [(64, 16), (1 << 15, 1 << 10)])
def test_bpe_round_trip(spark, monkeypatch, chunk, overlap):
    from tiktoken import Encoding
    from tiktoken.load import load_tiktoken_bpe

    monkeypatch.setattr(bpe, "CHUNK", chunk)
    monkeypatch.setattr(bpe, "OVERLAP", overlap)
    known = Encoding("known", pat_str=bpe.pattern(), mergeable_ranks=load_tiktoken_bpe(bpe.vocabulary_path()), special_tokens={})
    rng = random.Random(11)
    texts = [None, "", " " * 500, "a" * 500, "1234567890" * 40] + ["".join(rng.choice(["the ", "ä", "\n", "  ", "don't ", "99", "☃", "x"]) for _ in range(rng.randint(1, 900))) for _ in range(30)]
    got = {r.doc_id: r for r in bpe.digests(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    for i, t in enumerate(texts):
        ids = known.encode_ordinary(t or "")
        assert got[i].n_tokens == len(ids), i
        assert got[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), i
        assert got[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest(), i


def test_bpe_of_cut_texts(spark):
    from tiktoken import Encoding
    from tiktoken.load import load_tiktoken_bpe

    known = Encoding("known", pat_str=bpe.pattern(), mergeable_ranks=load_tiktoken_bpe(bpe.vocabulary_path()), special_tokens={})
    rng = random.Random(15)
    texts = [" " * 500, "a" * 500, "1234567890" * 40, "x" + " " * 100 + "y" * 200] + ["".join(rng.choice(["the ", "ä", "\n", "  ", "don't ", "99", "☃", "x"]) for _ in range(rng.randint(60, 900))) for _ in range(30)]
    assert sum(len(t) > 64 for t in texts) >= 30
    got = {r.doc_id: r.ids for r in bpe.encode(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), size=64, overlap=16).collect()}
    assert {i: np.frombuffer(b, "<u4").tolist() for i, b in got.items()} == {i: known.encode_ordinary(t) for i, t in enumerate(texts)}
