"""Edge cases, methods and pipeline stages of the training-data operators."""

import hashlib
import base64
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from deltaq.llm import bpe, mixing, order_minhash, pii, quality, suffix_dedup, url_filter, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_archives_give_payloads_and_revisits_back(spark):
    pages = [(1, "<p>a</p>"), (2, "<p>é</p>"), (3, "<p>a</p>"), (4, None), (5, ""), (6, "x" * 100_000)]
    got = {r.page_id: r for r in warc.round_trip(spark.createDataFrame([(i, f"http://h/{i}", h) for i, h in pages], "page_id long, url string, html string")).collect()}
    for i, h in pages:
        data = (h or "").encode()
        last = max(j for j, x in pages if (x or "") == (h or ""))
        want = (len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "response" if i == last else "revisit", None if i == last else last)
        assert (got[i].payload_bytes, got[i].payload_digest, got[i].record_type, got[i].refers_to) == want


def test_filters_on_headers(spark, tmp_path):
    warc.archive(spark.createDataFrame([(1, "u", "a"), (2, "u", "a"), (3, "u", "b")], "page_id long, url string, html string"), str(tmp_path))
    rows = warc.read(spark, str(tmp_path))
    assert rows.where("type = 'revisit'").count() == 1 and rows.where("type in ('response', 'none')").count() == 2
    assert rows.where("type in ('revisit', null)").count() == 1


def test_water_filling():
    assert mixing.water_fill([10, 100, 100], [5, 2, 1], 210, 3) == [30.0, 120.0, 60.0]
    assert mixing.water_fill([], [], 0, 3) == [] and mixing.water_fill([0, 5], [5, 2], 5, 3) == [0.0, 5.0]


def test_many_sources_are_filled_like_few(spark):
    rng = random.Random(1)
    rows = [(i, " ".join("w" * rng.randint(1, 9) for _ in range(rng.choice([0, 1, 5, 200]))), None if s == 9 else f"s{s}") for i in range(200) for s in [rng.randint(0, 9)]]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    few, many = (sorted(map(tuple, mixing.mix(docs, most=m).collect()), key=str) for m in (100, 3))
    assert few == many
    taken, target = {}, {}
    for r in mixing.mix(docs).collect():
        taken[r.source] = taken.get(r.source, 0) + r.taken
        target[r.source] = r.target
        assert r.taken <= 3 * r.size
    assert all(abs(taken[s] - target[s]) <= 1 for s in taken)


def test_mixed_documents_keep_their_columns(spark):
    rows = [(i, "a b c", "s", i, "x") for i in range(9)] + [(9, None, None, 0, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, size long, times string")
    out = mixing.apply_mix(docs)
    assert out.columns == docs.columns and {tuple(r) for r in out.collect()} <= set(rows)
    assert mixing.apply_mix(docs.limit(0)).count() == 0


def test_binomial_tail_is_exact():
    for k, n, p in ((0, 50, 0.02), (3, 200, 0.02), (10, 400, 0.05), (2500, 60_000, 0.05)):
        logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p) for i in range(k + 1)]
        top = max(logs)
        assert abs(quality.log_binomial_tail(k, n, p) - (top + math.log(math.fsum(math.exp(x - top) for x in logs)))) < 1e-7
    assert quality.needed(0.005, 0.05 / 16) == 1151 and quality.needed(0.02, 0.05 / 4) == 217
    assert quality.bound_holds(0, 1151, 0.005, 0.05 / 16) and not quality.bound_holds(0, 1150, 0.005, 0.05 / 16)


@pytest.mark.parametrize("n,granted", [(140, False), (160, True), (1100, True)])
def test_cutoffs_need_enough_labels(spark, n, granted):
    good = " ".join(f"w{i}" for i in range(40))
    bad = " ".join(f"#{i}|" for i in range(40))
    docs = [(i, good, "en", "mine", True) for i in range(n)] + [(n, bad, "en", "mine", None), (n + 1, None, None, "mine", False)]
    frame = spark.createDataFrame(docs, "doc_id long, text string, lang string, kept string, cut_repeat_share boolean")
    labels = spark.createDataFrame([(i, 1, 0) for i in range(n)], "doc_id long, quality int, toxic int")
    verdict = {r.doc_id: r.kept for r in quality.quality(frame, labels).collect()}
    assert all(verdict[i] for i in range(n)) and verdict[n] is not granted and verdict[n + 1] is False
    left = quality.keep_good(frame, labels)
    assert left.columns == frame.columns and left.count() == n + (not granted)
    assert {r.kept for r in left.collect()} == {"mine"}


def test_own_merges_are_those_of_the_library():
    enc = bpe.codec(bpe.vocabulary_path(), bpe.pattern())
    rng = random.Random(3)
    for _ in range(400):
        piece = "".join(rng.choice("abcdeé tionhes☃") for _ in range(rng.choice([1, 5, 30, 400]))).encode()
        want = list(enc.merge_piece(piece))
        assert list(enc.merge(piece)) == want and list(enc._merge_long(piece)) == want or len(want) == 1


def test_filter_loses_no_listed_url(spark):
    urls = [f"http://h{i}.com/p?a={i}" for i in range(3000)]
    keys = spark.createDataFrame([(u,) for u in urls[::2]], "canon string")
    bloom = url_filter.BlockedBloom(keys, "canon")
    got = {r.canon: r.possible for r in bloom.flagged(spark.createDataFrame([(u,) for u in urls], "canon string"), "canon").collect()}
    assert all(got[u] for u in urls[::2]) and sum(got[u] for u in urls[1::2]) < 150


def test_rules_and_list(spark):
    rows = [(1, "http://A.example.net/en/x"), (2, "http://b.net/"), (3, "https://example.com/de/?q"), (4, "http://w.org/fr/a#b"), (5, None), (6, "no scheme"), (7, "http://spam-farm.io/a"), (8, "http://ok.io")]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.filter_urls(pages, url_filter.listed(pages)).collect()}
    assert got[1] == ("a.example.net", "/en/x", "example.net/en/", "allow") and got[2][2:] == ("net/", "block")
    assert got[3][2:] == ("example.com/de/", "block") and got[4][2:] == ("org/fr/", "allow")
    assert got[5] == ("", "", None, "allow") == got[6] and got[7][2:] == (None, "block") and got[8] == ("ok.io", "", None, "allow")


def test_hot_minimisers_are_dealt_by_window(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "HOT_BYTES", 200)
    monkeypatch.setattr(suffix_dedup, "CHUNK_BYTES", 500)
    monkeypatch.setattr(suffix_dedup, "BUCKET_BYTES", 100)
    from test_llm import brute

    rng = random.Random(5)
    common = "".join(rng.choice("abcdefgh") for _ in range(60))
    docs = [(i, "".join(rng.choice("ijkl") for _ in range(rng.randint(0, 60))) + common[rng.randint(0, 8) :] + "".join(rng.choice("mnop") for _ in range(rng.randint(0, 60)))) for i in range(40)]
    docs += [(50, docs[3][1]), (50, docs[3][1]), (51, docs[3][1] + "é" * 70), (51, "é" * 90)]
    got = suffix_dedup.digests(spark.createDataFrame([*docs, (None, common)], "doc_id long, text string")).collect()
    want = brute([d for d in docs if d[0] < 51])
    assert {r.doc_id: (r.n_bytes, r.n_removed) for r in got if r.doc_id is not None and r.doc_id < 51} == want
    assert [(r.n_removed, r.n_spans) for r in got if r.doc_id is None] == [(0, 0)] and len(got) == len(docs) + 1


def test_equal_pieces_give_up_their_bytes_once_at_most(spark, monkeypatch):
    """each place of a shared passage was written and shuffled with its bytes."""
    from test_llm import brute

    rng = random.Random(8)
    draw = lambda n: "".join(rng.choice("abcdefghijklmnop") for _ in range(n))
    passage, heads = draw(600), [draw(60) for _ in range(3)]
    docs = [(i, heads[i % 3] + passage + draw(rng.randint(60, 90))) for i in range(60)]
    monkeypatch.setattr(suffix_dedup, "CHUNK_BYTES", 4000)
    written, write = [], suffix_dedup.Scratch.write

    def noted(space, df, name):
        out = write(space, df, name)
        if "piece" in out.columns:
            written.append(out.count())
        return out

    monkeypatch.setattr(suffix_dedup.Scratch, "write", noted)
    got = suffix_dedup.digests(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed) for r in got} == brute(docs)
    assert sum(written) < 300  # 60 documents with some 50 pieces of the passage each


def test_buckets_and_symbols_induce_the_same_array(monkeypatch):
    rng = np.random.RandomState(7)
    for dense in (0, 1 << 40):
        monkeypatch.setattr(suffix_dedup, "DENSE", dense)
        for n in (1, 2, 40, 3000):
            s = np.append(rng.randint(1, 5, n), 0)
            assert suffix_dedup.induced(s, 5).tolist() == sorted(range(n + 1), key=lambda i: s[i:].tolist())


def test_patterns_neither_recurse_nor_retry(spark):
    rows = [(1, "9" * 300_000), (2, "a@" + "b." * 100_000 + "c"), (3, "x" * 300_000), (4, "1." * 99_999 + "1"), (5, "+1" + " " * 300_000), (6, None)]
    got = {r.doc_id: (r.n_email, r.n_ip, r.n_card, r.n_phone) for r in pii.find(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (0, 0, 0, 0), 2: (1, 0, 0, 0), 3: (0, 0, 0, 0), 4: (0, 25_000, 0, 0), 5: (0, 0, 0, 0), 6: (0, 0, 0, 0)}


def test_secrets_are_found_by_their_context_only(spark):
    token = lambda i: hashlib.sha1(str(i).encode()).hexdigest()
    rows = [(i, f'x token = "{token(i)}" y') for i in range(6)] + [(7, 'x token = "abc123def" y'), (8, f"checksum of it {token(8)}")]
    frame = spark.createDataFrame([(*r, "kept") for r in rows], "doc_id long, text string, __marks string")
    got = {r.doc_id: r.spans for r in pii.find(frame).collect()}
    assert all(got[i] == "secret:11:51" for i in range(6)) and got[7] == "secret:11:20" and got[8] == ""
    left = {r.doc_id: tuple(r) for r in pii.redact(frame).collect()}
    assert left[7] == (7, 'x token = "[SECRET]" y', "kept") and left[8] == (*rows[7], "kept")
    assert pii.find(frame.limit(0)).count() == 0


def test_near_copies_of_nothing_and_of_repeated_rows(spark):
    text = " ".join(f"w{i}" for i in range(30))
    rows = [(1, text, "a"), (1, text, "a"), (2, text, "b"), (None, text, "c"), (3, None, "d")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, class string")
    assert sorted((r.doc_id or 0, r["class"]) for r in order_minhash.keep_one(frame).collect()) == [(0, "c"), (1, "a"), (3, "d")]
    assert order_minhash.near_copies(frame.limit(0)).count() == 0


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline as p

    rng = random.Random(9)
    text = lambda n: " ".join(f"v{rng.randint(0, 9999)}" for _ in range(n))
    base = text(80)
    docs = [(i, text(60), "en", f"s{i % 3}", 0) for i in range(30)] + [(100, base, "en", "s0", 0), (101, base + " end", "en", "s1", 0), (102, "short", "en", "s1", 0), (103, None, None, None, None), (104, text(40) + " mail a@b.org", "en", "s2", 0)]
    spark.createDataFrame(docs, DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    rows, kept = spark.read.parquet(f"{tmp_path}/documents.parquet"), []
    for i, (name, stage) in enumerate(p.STAGES):
        stage(spark, rows, str(tmp_path)).write.parquet(f"{tmp_path}/{name}")
        rows = spark.read.parquet(f"{tmp_path}/{name}")
        kept.append(rows.collect())
        assert i == len(p.STAGES) - 1 or rows.columns == [c.split()[0] for c in DOCS.split(", ")]
    assert {r.doc_id for r in kept[0]} == {*range(30), 100, 101, 104}
    assert {r.doc_id for r in kept[1]} == {*range(30), 100, 104}
    assert [r.text[-12:] for r in kept[2] if r.doc_id == 104] == ["mail [EMAIL]"]
    times = {r.doc_id: sum(x.doc_id == r.doc_id for x in kept[3]) for r in kept[2]}
    assert max(times.values()) <= 3 and len(kept[4]) == len(kept[3])
    assert all(r.decoded_sha256 == hashlib.sha256(next(x.text for x in kept[3] if x.doc_id == r.doc_id).encode()).hexdigest() for r in kept[4])


def test_near_copies_of_groups_that_fall_apart_equal_brute_force(spark):
    """Texts that share a passage, some near, some not: every pair of a bucket is decided."""
    r, rows = random.Random(11), []
    for _ in range(12):
        base = [f"w{r.randrange(400)}" for _ in range(120)]
        for c in range(14):
            t = list(base) if c % 2 else base[:70] + [f"w{r.randrange(400)}" for _ in range(50)]
            for _ in range(r.randint(0, 22)):
                t[r.randrange(len(t))] = f"x{r.randrange(5000)}"
            rows.append((len(rows), " ".join(t)))
    buckets = [set(order_minhash.sketches(order_minhash.word_ids(t))) for _, t in rows]
    least = {i: i for i, _ in rows}
    for i, a in rows:
        for j, b in rows[:i]:
            if least[i] != least[j] and buckets[i] & buckets[j] and order_minhash.edit_distance(*order_minhash.numbered(a, b), 24) is not None:
                low, high = sorted((least[i], least[j]))
                least = {x: low if c == high else c for x, c in least.items()}
    got = {x.doc_id: x.class_id for x in order_minhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == least


def test_buckets_take_one_shuffle_and_counts_meet_a_text_once(spark, monkeypatch):
    """Sketches' rows were shuffled by bucket twice, and counts joined to a text in every bucket."""
    rng = random.Random(12)
    base = [f"w{rng.randint(0, 10**6)}" for _ in range(60)]
    other = lambda n: " ".join([*base[:n], *(f"v{rng.randint(0, 10**6)}" for _ in range(60 - n))])
    rows = [(1, " ".join(base)), (2, " ".join([*base[:58], "x", "y"])), (3, other(35)), (4, other(40)), *[(5, other(45))] * 1, (7, None)]
    rows += [rows[4]] * 30
    plans, write = {}, order_minhash.Scratch.write

    def noted(space, df, name):
        plans.setdefault(name, []).append(df._jdf.queryExecution().toString())
        return write(space, df, name)

    monkeypatch.setattr(order_minhash.Scratch, "write", noted)
    got = {r.doc_id: r.class_id for r in order_minhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 4, 5: 5, 7: 7}
    (buckets,) = plans["omh-buckets"]
    assert buckets.split("== Physical Plan ==")[1].split("== ")[0].count("hashpartitioning(key") == 1
    assert any("collect_set" in plan for plan in plans["omh-rest"])


def test_words_rule_out_what_bins_leave_and_no_common_pair_is_lost():
    """Bins of counts alone left 176615 pairs of check_h to be joined with their texts, of which 89 % have too few words in common."""
    rng = random.Random(13)
    base = [f"w{rng.randrange(900)}" for _ in range(700)]
    changed = lambda n: [f"x{rng.randrange(10**9)}" if at < n else w for at, w in enumerate(base)]
    texts = [base, changed(100), changed(139), changed(139), changed(175), changed(180)]
    ids = [order_minhash.word_ids(" ".join(t)) for t in texts]
    side = [np.arange(6), np.arange(6), np.full(6, 700), np.stack([np.frombuffer(order_minhash.signature(x), np.uint8) for x in ids]), [np.frombuffer(order_minhash.short_ids(x), np.uint16) for x in ids]]
    none, two = [np.zeros(0, np.int64)] * 6, [np.array([0, 3]), np.array([2, 3]), *[np.array([1])] * 4]
    pairs = lambda earlier: set(zip(*order_minhash.near_pairs((*side, earlier), (*side, earlier, np.ones(6, bool)))))
    near = {(a, b) for b in range(6) for a in range(b) if order_minhash.edit_distance(ids[a], ids[b], 140) is not None}
    assert near == {(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)} == pairs(none)
    assert pairs(two) == near - {(0, 1), (2, 3)}


def test_a_pair_of_many_buckets_is_compared_in_one(spark, monkeypatch):
    """On check_h each pair was given out by some 39 buckets."""
    rng = random.Random(14)
    moved, rest = ([f"w{rng.randrange(10**6)}" for _ in range(n)] for n in (15, 85))
    rows = [(i, " ".join(rest[:at] + moved + rest[at:])) for i, at in enumerate(range(0, 81, 20))]  # same words, distances of 30
    found, grouped = [], type(spark.range(1).groupBy("id"))
    apply = grouped.applyInArrow

    def noted(groups, func, schema):
        out = apply(groups, func, schema)
        found.append(sorted(map(tuple, out.collect())))
        return out

    monkeypatch.setattr(grouped, "applyInArrow", noted)
    got = {r.doc_id: r.class_id for r in order_minhash.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: i for i in range(5)}
    assert found == [[(i, j) for i in range(5) for j in range(i + 1, 5)]]
