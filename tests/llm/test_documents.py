import hashlib
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from fairshare.llm import common, jaccard_join, mixing, packing, quality_model, quality_rules, repeats, sharding
from tests.llm import cases


@pytest.fixture(scope="module")
def docs(spark):
    return cases.frame(spark).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return cases.frame(spark, [])


# --- sharding


def check_shards(rows, source, shards):
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in rows) == Counter((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, *_ in source)
    by = {}
    for r in rows:
        assert r.law == "bytes" and r.grown_shard is None and 0 <= r.shard < shards
        by.setdefault(r.shard, []).append(r)
    for own in by.values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
    return {k: sum(r["size"] for r in own) for k, own in by.items()}


def test_sharding_handles_awkward_documents(docs):
    check_shards(sharding.shard_documents(docs, shards=4).collect(), cases.documents(), 4)


def test_sharding_balances_a_hot_source_with_copies(spark):
    rows = [(i, "copy " * 20 if i % 3 else cases.text(i, 20 + i % 7), "en", "hot" if i % 4 else f"s{i % 9}") for i in range(3000)]
    sums = check_shards(sharding.shard_documents(cases.frame(spark, rows), shards=8).collect(), rows, 8)
    assert len(sums) == 8 and max(sums.values()) < 1.02 * sum(sums.values()) / 8


def test_sharding_splits_rows_that_are_all_equal_in_metadata(spark, monkeypatch):
    monkeypatch.setattr(sharding, "SORTABLE", 50)
    rows = [(i, "same", "en", "one") for i in range(2000)]
    sums = check_shards(sharding.shard_documents(cases.frame(spark, rows), shards=5).collect(), rows, 5)
    assert len(sums) == 5 and max(sums.values()) < 1.05 * sum(sums.values()) / 5


def test_sharding_tells_close_names_apart(spark, monkeypatch):
    monkeypatch.setattr(sharding, "SORTABLE", 50)
    rows = [(i, "same", "en", f"source{i % 4}") for i in range(2000)] + [(i, "same", "en", None) for i in range(2000, 2300)] + [(5, "same", "en", "source1")] * 200
    sums = check_shards(sharding.shard_documents(cases.frame(spark, rows), shards=6).collect(), rows, 6)
    assert len(sums) == 6 and max(sums.values()) < 1.1 * sum(sums.values()) / 6


def test_sharding_tells_strings_with_a_long_common_prefix_apart(spark):
    """Sources that differ after more than seven bytes, and string ids."""
    rows = [(f"document-with-a-long-name-{i}", "x" * 50, "en", f"https://example.org/{'ab'[i % 2]}") for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id string, text string, lang string, source string")
    found = {r.doc_id: r.shard for r in sharding.shard_documents(docs, shards=2).collect()}
    assert {found[i] for i, _, _, s in rows if s.endswith("a")} == {0} and {found[i] for i, _, _, s in rows if s.endswith("b")} == {1}
    many = sharding.shard_documents(docs.withColumn("source", F.lit(None).cast("string")), shards=8).groupBy("shard").count().collect()
    assert sorted(r["count"] for r in many) == [50] * 8


def test_sharding_into_a_thousand(spark):
    rows = [(i, "y" * (20 + i % 7), "en", f"s{i % 3}") for i in range(6000)]
    sizes = [r["s"] for r in sharding.shard_documents(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string"), shards=1000).groupBy("shard").agg(F.sum("size").alias("s")).collect()]
    assert len(sizes) == 1000 and max(sizes) <= 2 * sum(sizes) / 1000


def test_sharding_by_target_bytes_and_of_nothing(spark, empty):
    rows = [(i, "word " * 30, "en", "s") for i in range(400)]
    out = sharding.shard_documents(cases.frame(spark, rows), shards=None, target_bytes=151 * 50).collect()
    assert len({r.shard for r in out}) == 8
    assert sharding.shard_documents(empty).collect() == []


def test_written_shards_hold_the_documents(spark, docs, tmp_path):
    sharding.write_shards(docs.where("doc_id is not null"), str(tmp_path / "out"), shards=3)
    back = spark.read.parquet(str(tmp_path / "out"))
    assert back.count() == docs.where("doc_id is not null").count() and "text" in back.select("document.*").columns


# --- packing


def test_packing_round_trip(spark, docs, empty):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.default_vocabulary())
    rows = packing.packed_documents(docs).collect()
    want = Counter()
    for i, t, *_ in cases.documents():
        ids = np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        for k, (s, n) in enumerate(packing.pieces(len(ids), 1024)):
            want[(i, k, s, n, zlib.crc32(ids[s : s + n].tobytes()))] += 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == want
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for own in bins.values():
        own.sort()
        assert [o for o, _ in own] == [sum(n for _, n in own[:k]) for k in range(len(own))] and sum(n for _, n in own) <= 1024
    plain = packing.best_fit(Counter(r.length for r in rows), 1024)
    assert -(-sum(r.length for r in rows) // 1024) <= len(bins) <= sum(plain.values())
    assert packing.packed_documents(empty).collect() == []
    sequences = packing.packed_sequences(docs).collect()
    assert len(sequences) == len(bins) and sum(len(r.ids) for r in sequences) == sum(r.length for r in rows)


def test_special_token_strings_encode_as_the_tokenizer_does():
    from tokenizers import Tokenizer

    encode, slow = packing.encoder(packing.default_vocabulary()), Tokenizer.from_file(packing.default_vocabulary())
    for t in ("a<|endoftext|>b", "<|endoftext|>", "", "  x\n\n y", "naïve café 123's"):
        assert encode(t) == slow.encode(t, add_special_tokens=False).ids


@pytest.mark.parametrize("seed", range(4))
def test_local_search_keeps_items_and_never_needs_more_bins(seed):
    rng = np.random.default_rng(seed)
    counts = {int(s): int(n) for s, n in zip(rng.integers(1, 101, 30), rng.integers(1, 20, 30), strict=True)}
    first = packing.best_fit(counts, 100)
    last = packing.improved(first, 100)
    for bins in (first, last):
        held = Counter()
        for content, n in bins.items():
            assert sum(s * k for s, k in content) <= 100
            for s, k in content:
                held[s] += k * n
        assert held == Counter(counts)
    assert sum(last.values()) <= sum(first.values())


def test_special_and_odd_texts_encode_as_the_tokenizers_library_does(sf_dir):
    """The whole sample table and odd texts: no id differs from that library's."""
    import duckdb
    from tokenizers import Tokenizer

    path = packing.default_vocabulary()
    slow, fast = Tokenizer.from_file(path), packing.encoder(path)
    texts = [r[0] for r in duckdb.sql(f"select text from '{sf_dir}/documents.parquet' where text is not null").fetchall()]
    texts += ["", " ", "\n", "\t \t", "a  b   c", " \u00a0x\u2003y", "\u200b\u200d", "it's I'LL we've", "12 345,6", "\r\n\r\n x", "<|endoftext|>", "a<|endoftext|> b", "e\u0301\u0301", "\U0001f600\U0001f3fd", "\x00\x1f\x7f", "漢字かな", "x" * 5000, " " * 300 + "x", "²³½ Ⅷ", "\u2028a\u2029\x85b"]
    for t in texts:
        assert fast(t) == slow.encode(t, add_special_tokens=False).ids, t[:80]


def test_local_search_frees_many_bins_and_runs_to_its_end():
    """Lengths with which best fit alone does badly: the search frees bins, takes more steps than any small cap, and stops where no step helps."""
    rng = np.random.default_rng(1)
    counts = {int(s): int(n) for s, n in zip(*np.unique(rng.integers(300, 400, 3000), return_counts=True), strict=True)}
    first, told = packing.best_fit(counts, 1024), []
    last = packing.improved(first, 1024, told)
    assert sum(last.values()) <= 0.97 * sum(first.values()) and told[0] > 2_000
    assert packing._step(last, 1024, set()) is None


def test_local_search_empties_a_bin_by_exchange():
    # 6+3 | 7+2 | 2 | with capacity 10: moving the 2 needs an exchange 3 for 2 first
    start = Counter({((6, 1), (3, 1)): 1, ((5, 1), (4, 1)): 1, ((2, 1),): 1})
    assert sum(packing.improved(start, 10).values()) <= 3
    assert sum(packing.improved(Counter({((6, 1), (3, 1)): 1, ((1, 1),): 1}), 10).values()) == 1


def test_cutting_puts_the_short_piece_first():
    assert packing.pieces(2500, 1024) == [(0, 452), (452, 1024), (1476, 1024)]
    assert packing.pieces(1024, 1024) == [(0, 1024)] and packing.pieces(2048, 1024) == [(0, 1024), (1024, 1024)]


# --- quality classifier


def test_classifier_learns_and_scores_everything(spark, docs, empty):
    good = [(1000 + i, cases.text(i, 60 + i % 50), "en", "a") for i in range(150)]
    junk = [(2000 + i, "#*$ %%% " * (20 + i % 30) + cases.text(i, 5), "en", "a") for i in range(60)]
    labels = spark.createDataFrame([(i, 1, 0) for i, *_ in good] + [(i, 0, 0) for i, *_ in junk] + [(1000, 0, 0), (None, 1, 0), (99, None, 0)], "doc_id long, quality int, toxic int")
    rows = quality_model.quality_scores(cases.frame(spark, good + junk + cases.documents()), labels).collect()
    assert len(rows) == 210 + len(cases.documents()) and all(0 <= r.score <= 1 for r in rows)
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) or r.doc_id is None
        assert r.predicted == (1 if r.score >= 0.3 else 0)
    held = {r.doc_id: r.predicted for r in rows if r.held_out and r.doc_id and r.doc_id >= 1001}
    assert sum(p == (1 if i < 2000 else 0) for i, p in held.items()) >= 0.95 * len(held)
    assert quality_model.quality_scores(empty, labels).collect() == []
    assert all(r.score == 0.5 for r in quality_model.quality_scores(docs, labels.where("false")).collect())


def plain_statistics(text):
    """The statistics of a text, by loops and dictionaries."""
    import math

    raw = (text or "").encode()
    if not raw:
        return [0.0] * 19
    n, share = len(raw), lambda keep: math.sqrt(sum(1 for b in raw if keep(b)) / len(raw))
    words = [w for w in cases.words(text)]
    lines = [x for x in raw.split(b"\n") if x.strip()]
    out = [math.log(1 + n), math.log(1 + len(words)) if words else 0.0]
    out += [share(lambda b: chr(b) in "#*$%&|<>"), share(lambda b: chr(b) in "!\"'()+,-./:;=?@[\\]^_`{}~"), share(lambda b: 48 <= b <= 57), share(lambda b: 65 <= b <= 90), share(lambda b: b in (9, 10, 11, 12, 13, 32)), share(lambda b: b == 10), share(lambda b: b >= 128)]
    out.append(-sum(c / n * math.log(c / n) for c in Counter(raw).values()))
    if not words:
        return out + [0.0] * 9
    sizes = [len(w.encode()) for w in words]
    mean = sum(sizes) / len(sizes)
    triples = list(zip(words, words[1:], words[2:]))
    out += [math.log(mean), math.log(1 + math.sqrt(sum((x - mean) ** 2 for x in sizes) / len(sizes))), math.log(max(sizes)), math.log(len(set(words)) / len(words)), math.sqrt(max(Counter(words).values()) / len(words))]
    out += [math.sqrt(1 - len(set(triples)) / len(triples)) if triples else 0.0, math.sqrt(1 - len(set(lines)) / len(lines)) if lines else 0.0]
    return out + [math.sqrt(sum(1 for w in words if set(w) & set("#*$%&|<>")) / len(words)), math.log(1 + n / max(1, len(lines)))]


def test_classifier_equals_brute_force(spark):
    """The whole query in plain numpy: statistics, classes' shrunk covariances, log-density differences, fold, prediction."""
    rows = [(i, cases.text(i, 30 + i % 60) + "\n" * (i % 3) + ("A line again\n" * (i % 5) if i % 7 else ""), "en", "a") for i in range(160)]
    rows += [(500 + i, "#*$ 12 %% Straße\n" * (5 + i % 20) + cases.text(i, 5 + i % 9), "de", "b") for i in range(70)] + [(900, None, "en", "a"), (901, "", None, None), (902, " \n ", "en", "a"), (903, "word " * 20_000, "en", "a")]
    marks = [(i, 1 if i < 500 else 0) for i, *_ in rows if i % 11 and i < 900] + [(3, 0), (7777, 1), (None, 1), (900, None)]
    found = {r.doc_id: r for r in quality_model.quality_scores(cases.frame(spark, rows), spark.createDataFrame(marks, "doc_id long, quality int")).collect()}
    label = {}
    for i, q in marks:
        if i is not None and q is not None:
            label[i] = min(q, label.get(i, 1))
    x = {i: np.array(plain_statistics(t)) for i, t, *_ in rows}
    held = {i: zlib.crc32(str(i).encode()) % 5 == 0 for i in x}
    own = [np.array([x[i] for i in x if label.get(i) == c and not held[i]]) for c in (0, 1)]
    cov = [np.cov(v.T, bias=True) for v in own]
    pooled = sum(len(v) * c for v, c in zip(own, cov, strict=True)) / sum(map(len, own))
    shrunk = [0.95 * (0.5 * c + 0.5 * pooled) + 0.05 * np.diag(np.maximum(np.diag(pooled), 1e-6)) for c in cov]
    for i, v in x.items():
        density = [-0.5 * (v - o.mean(0)) @ np.linalg.solve(c, v - o.mean(0)) - 0.5 * np.linalg.slogdet(c)[1] for o, c in zip(own, shrunk, strict=True)]
        z = np.clip(0.5 * (density[1] - density[0] + np.log(len(own[1]) / len(own[0]))), -40, 40)
        score = 1 / (1 + np.exp(-z))
        assert abs(found[i].score - score) < 1e-6, (i, found[i].score, score)
        assert found[i].held_out == held[i] and (abs(score - 0.3) < 1e-6 or found[i].predicted == int(score >= 0.3))
    assert len(found) == len(rows)


def test_scores_ignore_held_out_labels(spark, docs):
    rows = [(i, cases.text(i, 40 + i % 9) if i % 3 else "## " * 30, "en", "a") for i in range(120)]
    labels = [(i, 1 if i % 3 else 0, 0) for i in range(120)]
    turned = [(i, 1 - q if zlib.crc32(str(i).encode()) % 5 == 0 else q, t) for i, q, t in labels]
    a, b = ({r.doc_id: r.score for r in quality_model.quality_scores(cases.frame(spark, rows), spark.createDataFrame(x, "doc_id long, quality int, toxic int")).collect()} for x in (labels, turned))
    assert all(abs(a[i] - b[i]) < 1e-9 for i in a)


def test_discriminant_is_the_density_difference():
    rng = np.random.default_rng(3)
    x = [rng.normal(size=(400, 3)) @ np.diag([1, 2, 0.5]), rng.normal(size=(300, 3)) + 1]
    m = quality_model.Discriminant.fit(np.array([400, 300]), np.array([v.sum(0) for v in x]), np.array([v.T @ v for v in x]), 0.0, 0.0, 1.0)
    p = rng.normal(size=(5, 3))
    def density(v, c):
        cov, d = np.cov(x[c].T, bias=True), v - x[c].mean(0)
        return -0.5 * d @ np.linalg.inv(cov) @ d - 0.5 * np.log(np.linalg.det(cov))
    want = [1 / (1 + np.exp(-(density(v, 1) - density(v, 0) + np.log(300 / 400)))) for v in p]
    assert np.allclose(m.score(p), want)


# --- Jaccard join


def jaccard_truth(rows, percent=75):
    sets = [(i, cases.shingles(t)) for i, t, *_ in rows]
    pairs = [(a, b) for k, (a, s) in enumerate(sets) for b, t in sets[:k] if a is not None and b is not None and s and t and 100 * len(s & t) >= percent * len(s | t)]
    comp = cases.roots({i for i, _ in sets if i is not None}, pairs)
    return Counter((i, len(s), comp.get(i)) for i, s in sets)


def jaccard_found(df, **options):
    return Counter((r.doc_id, r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(df, **options).collect())


def test_jaccard_against_all_pairs(docs, empty):
    assert jaccard_found(docs) == jaccard_truth(cases.documents())
    assert jaccard_found(empty) == Counter()


def chained(n=60, size=160, step=6):
    """Near copies in a chain: neighbours are linked, far ones are not; a common passage in all of them."""
    rows, w = [], cases.text(5, size).split()
    for k in range(n):
        for j in range(step):
            w[(k * step + j) % size] = f"c{k}x{j}"
        rows.append((k * 7 % n, " ".join(w), "en", "a"))
    return rows


@pytest.mark.parametrize("frequent, long, chunks", [(2, 10_000, 4096), (2, 40, 1), (1000, 10_000, 2)])
def test_jaccard_on_frequent_tokens_long_documents_and_chains(spark, frequent, long, chunks, monkeypatch):
    monkeypatch.setattr(jaccard_join, "CHUNK_DOCS", 16)
    rows = chained() + chained(30, 40, 2) + [(500 + i, cases.text(9, 100) + " " + cases.text(600 + i, 12), "en", "b") for i in range(40)] + [(700 + i, cases.text(9, 60) + " " + cases.text(900 + i, 60), "en", "b") for i in range(40)]
    rows = [(k, *r[1:]) for k, r in enumerate(rows)]
    assert jaccard_found(cases.frame(spark, rows), frequent=frequent, long=long, bucket_tokens=500, bucket_chunks=chunks) == jaccard_truth(rows)


def test_jaccard_links_by_a_frequent_token_before_rare_ones(spark):
    """The pair's first common token is in many prefixes, its further ones, of as many documents or more, in these two only."""
    common = [f"c{i}" for i in range(17)]
    words = [(900, ["often", *common, "x1", "x2"]), (901, ["often", *common, "y1", "y2"])]
    words += [(50, ["often", *common[:3]])]  # the pivot of the frequent token
    words += [(100 + i, ["often", f"d{i}"]) for i in range(60)]
    words += [(200 + i, [*common, f"d{i}", *(f"own{i}x{j}" for j in range(10))]) for i in range(200)]
    rows = [(i, " ".join(w), "en", "a") for i, w in words]
    pairs = [(a, b) for k, (a, s) in enumerate(words) for b, t in words[:k] if 100 * len(set(s) & set(t)) >= 75 * len(set(s) | set(t))]
    comp = cases.roots([i for i, _ in words], pairs)
    assert pairs == [(901, 900)]
    assert jaccard_found(cases.frame(spark, rows), ngram=1) == Counter((i, len(w), comp[i]) for i, w in words)


@pytest.mark.parametrize("seed", [1, 2])
def test_jaccard_of_random_sets_against_all_pairs(spark, seed):
    """Sets of a few words of uneven frequency, so that orders by documents and by prefixes differ."""
    rng = np.random.default_rng(seed)
    weight = 1 / np.arange(3, 403)
    words = []
    for i in range(150):
        base = [f"w{k}" for k in rng.choice(400, rng.integers(8, 40), replace=False, p=weight / weight.sum())]
        for j in range(3):
            words.append((10 * i + j, [w for w in base if rng.random() > 0.1] + [f"own{i}x{j}x{k}" for k in range(rng.integers(0, 3))]))
    rows = [(i, " ".join(w), "en", "a") for i, w in words]
    pairs = [(a, b) for k, (a, s) in enumerate(words) for b, t in words[:k] if 100 * len(set(s) & set(t)) >= 75 * len(set(s) | set(t))]
    comp = cases.roots([i for i, _ in words], pairs)
    for frequent, long in ((2, 256), (5, 15)):
        assert jaccard_found(cases.frame(spark, rows), ngram=1, frequent=frequent, long=long) == Counter((i, len(w), comp[i]) for i, w in words)


def test_word_hashes_fold_ascii_case_only():
    a, b, c = (jaccard_join.shingle_sets([x.encode()])[0] for x in ("Ab cD e f g h", "aB Cd E F G H", "Éb cd e f g h"))
    assert (a == b).all() and len(set(a) & set(c)) == 1


# --- quality rules


def stats_truth(t):
    w, t = cases.words(t), t or ""
    at = {}
    for i in range(len(w) - 2):
        at.setdefault(tuple(w[i : i + 3]), []).append(i)
    hit = {j for v in at.values() if len(v) > 1 for i in v for j in (i, i + 1, i + 2)}
    lines = [x for x in t.split("\n") if cases.words(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(hit)


def test_rule_statistics_and_verdicts(spark, docs, empty):
    labels = spark.createDataFrame([(0, 1, 0), (0, 0, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    rows = quality_rules.quality_verdicts(docs, labels).collect()
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in rows) == Counter((i, *stats_truth(t)) for i, t, *_ in cases.documents())
    for r in rows:
        assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words) and (not r.kept or not r.base_failed)
        assert r.kept == (not r.base_failed)  # too few labels to reject anything more
    assert quality_rules.quality_verdicts(empty, labels).collect() == []
    kept = quality_rules.kept_documents(docs, labels)
    assert kept.columns == docs.columns and kept.count() == sum(r.kept for r in rows)


def binomial(n, k, p):
    from math import comb

    return sum(comb(n, j) * p**j * (1 - p) ** (n - j) for j in range(k + 1))


def test_binomial_tail(spark):
    cases_ = [(100, 0), (500, 1), (2000, 5), (40, 39), (5000, 20)]
    got = spark.createDataFrame(cases_, "n long, k long").select(quality_rules.binomial_tail(F.col("n"), F.col("k"), 0.005)).collect()
    for (n, k), r in zip(cases_, got, strict=True):
        assert abs(r[0] - (1.0 if k >= n * 0.005 else binomial(n, k, 0.005))) < 1e-9


def test_cutoffs_hold_the_risk_in_each_stratum(spark):
    rows = [("en", True, 1, 100, 0, 10, 0, 60)] * 4000 + [("en", True, 30, 100, 0, 10, 0, 60)] * 2 + [("en", False, 90, 100, 0, 10, 0, 60)] * 300 + [(None, True, 50, 100, 0, 10, 0, 60)] * 30 + [(None, False, 90, 100, 0, 10, 0, 60)] * 9 + [("fr", True, 1, 100, 0, 10, 0, 60)] * 4000
    df = spark.createDataFrame(rows, "lang string, good boolean, n_symbols long, word_chars long, n_dup_lines long, n_lines long, n_repeat_words long, n_words long")
    cuts = {r.stratum: r for r in quality_rules.choose_cutoffs(df, "lang", "good").collect()}
    assert 10 <= cuts["en"].cut_symbols <= 390 and cuts["en"].cut_repeats is None  # nothing bad is left for other rules
    assert cuts[None].cut_symbols is None  # thirty good documents prove nothing
    assert cuts["fr"].cut_symbols is None  # nothing bad to catch


def test_a_rule_that_would_lose_too_many_stays_lenient(spark):
    rows = [("en", True, 5, 100, 0, 10, 0, 60)] * 4000 + [("en", True, 20, 100, 0, 10, 0, 60)] * 60 + [("en", False, 25, 100, 0, 10, 0, 60)] * 50 + [("en", False, 8, 100, 0, 10, 40, 60)] * 50
    df = spark.createDataFrame(rows, "lang string, good boolean, n_symbols long, word_chars long, n_dup_lines long, n_lines long, n_repeat_words long, n_words long")
    cut = quality_rules.choose_cutoffs(df, "lang", "good").first()
    assert 200 <= cut.cut_symbols < 250 and cut.cut_repeats is not None and cut.cut_dup_lines is None


# --- mixing


def test_water_filling():
    assert mixing.water_fill([10, 10, 10], [3, 1, 2], 30, 2) == [15.0, 5.0, 10.0]
    assert mixing.water_fill([10, 100, 100], [3, 1, 2], 120, 1) == pytest.approx([10, 110 / 3, 220 / 3])
    assert mixing.water_fill([1, 1], [1, 1], 99, 2) == [2, 2] and mixing.water_fill([], [], 0, 2) == [] and mixing.water_fill([0, 5], [1, 1], 5, 2) == [0, 5]


@pytest.mark.parametrize("per_bucket", [2000, 3])
def test_mix_meets_its_targets(spark, docs, empty, per_bucket):
    rows = mixing.mix(docs, rows_per_bucket=per_bucket).collect()
    assert Counter((r.doc_id, r["size"]) for r in rows) == Counter((i, len(cases.words(t))) for i, t, *_ in cases.documents())
    names = sorted({r.source for r in rows if r.source is not None}, key=str.encode) + [None]
    totals = [sum(r["size"] for r in rows if r.source == s) for s in names]
    targets = mixing.water_fill(totals, [(3, 1, 2)[i % 3] for i in range(len(names))], 1.5 * sum(totals), 2)
    for s, n, t in zip(names, totals, targets, strict=True):
        own = [r for r in rows if r.source == s]
        assert all(r.source_size == n and abs(r.target - t) < 1e-6 and r.taken <= 2 * r["size"] and r.taken == r.times * r["size"] for r in own)
        assert abs(sum(r.taken for r in own) - t) <= max(r["size"] for r in own)
    assert sorted(map(str, rows)) == sorted(map(str, mixing.mix(docs.repartition(5), rows_per_bucket=per_bucket).collect()))
    assert mixing.mix(empty).collect() == []
    out = mixing.mixed_documents(docs)
    assert out.columns == docs.columns


def test_mix_of_many_documents_is_near(spark):
    rows = [(i, "w " * (i % 17 + 1), "en", f"s{i % 5 if i % 3 else 0}") for i in range(3000)]
    out = mixing.mix(cases.frame(spark, rows), rows_per_bucket=20).groupBy("source", "target").agg(F.sum("taken").alias("t")).collect()
    assert all(abs(r.t - r.target) <= 17 for r in out)


# --- repeats


def repeats_truth(rows, length=400):
    texts = [(t or "").encode() for _, t, *_ in rows]
    out = Counter()
    for (i, *_), t, c in zip(rows, texts, cases.covered(texts, length), strict=True):
        out[(i, len(t), sum(c), cases.runs(c), hashlib.sha256(bytes(b for b, x in zip(t, c, strict=True) if not x)).hexdigest())] += 1
    return out


def repeats_found(df, **options):
    return Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.without_repeats(df, **options).collect())


def test_repeats_against_all_strings(docs, empty):
    assert repeats_found(docs) == repeats_truth(cases.documents())
    assert repeats_found(empty) == Counter()


@pytest.mark.parametrize("common, bucket", [(20_000, 1_000_000), (2, 1_000_000), (20_000, 2_000)])
def test_repeats_of_short_strings_in_every_path(spark, common, bucket, monkeypatch):
    rng = np.random.default_rng(5)
    parts = [cases.text(i, 30) for i in range(12)]
    rows = [(k, "".join(parts[j] if j < 12 else cases.text(1000 + k, 9) for j in rng.integers(0, 16, 6)), "en", "a") for k in range(60)]
    rows += [(90, "ab" * 400, "en", "a"), (91, "a" * 300, "en", "a"), (92, "é" * 200, "en", "a"), (93, parts[0][:70], "en", "a")]
    found = repeats_found(cases.frame(spark, rows), length=60, gram=16, common=common, bucket_bytes=bucket)
    assert found == repeats_truth(rows, 60)


def test_repeats_in_segments(spark, monkeypatch):
    raw = (cases.text(1, 900) + cases.text(2, 50) + cases.text(1, 900)).encode()
    monkeypatch.setattr(repeats, "SEGMENT", 1000)
    got = [tuple(int(x) for x in row) for s in repeats.stretches(np.frombuffer(raw, np.uint8)) for row in zip(s[4], s[2], strict=True)]
    assert sum(n for _, n in got) == len(raw) - 399 and [a for a, _ in got] == sorted(a for a, _ in got)


def test_kept_text_drops_cut_characters(spark):
    body = "ü" * 150
    rows = repeats.without_repeats(cases.frame(spark, [(1, "a" + body + cases.text(1, 60), "en", "a"), (2, "b" + body + cases.text(2, 60), "en", "a")]).select("doc_id", "text"), as_text=True, length=251, gram=32).collect()
    for r in rows:
        r.kept_text.encode().decode()


# --- shared


def test_ranks_are_gapless_and_running_sums_match(spark):
    df = spark.range(500).select((F.col("id") % 3).alias("g"), F.col("id").alias("v"), F.lit(2).alias("w"))
    rows = common.ranked(df, ["g"], [F.col("v")], "r", per_chunk=40, running={"before": F.col("w")}).collect()
    for g in range(3):
        own = sorted((r.r, r.before) for r in rows if r.g == g)
        assert [a for a, _ in own] == list(range(len(own))) and [b for _, b in own] == [2 * k for k in range(len(own))]


def test_components_with_hubs(spark, monkeypatch):
    monkeypatch.setattr(common, "HUB_ROWS", 5)
    pairs = [(1000, i) for i in range(60)] + [(i, 2000 + i) for i in range(0, 60, 7)] + [(i + 500, 3000) for i in range(40)] + [(3000, 4000), (4000, 4001)]
    got = {r.id: r.component for r in common.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == cases.roots({x for p in pairs for x in p}, pairs)


def test_components(spark):
    pairs = [(i, i + 1) for i in range(0, 80)] + [(100, 200), (200, 150), (150, 300), (7, 400), (500, 500)]
    got = {r.id: r.component for r in common.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    want = cases.roots({x for p in pairs for x in p}, pairs)
    assert got == {k: v for k, v in want.items() if k != 500}
    assert common.components(spark.createDataFrame([], "a long, b long")).collect() == []
