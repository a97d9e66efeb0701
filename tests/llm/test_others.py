import hashlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from fairshare.llm import chat, vector_neardup, warc
from tests.llm import cases

# --- WARC

FAKE = "WARC/1.1\r\nWARC-Type: response\r\nPage-Id: 99\r\nContent-Length: 5\r\n\r\nHTTP/1.1 200\r\n\r\nabc\r\n\r\n"
PAGES = [(i, f"http://x/{i} y\r\nz", f"p{i} " * (i * 7 % 300) + (FAKE * (i % 3) if i % 4 == 0 else "") + "é" * i + ("WARC/1.1\r\n" if i % 5 == 0 else "")) for i in range(120)]
PAGES += [(500, None, None), (501, "u", ""), (None, "u", "null page " * 30), (600, "a", "same " * 50), (601, "a", "same " * 50), (602, "a", "same " * 50), (602, "a", "same " * 50), (603, "s", "short"), (604, "s", "short")]


def warc_truth(rows):
    first = {}
    for i, _, h in rows:
        b = (h or "").encode()
        if len(b) >= 100 and i is not None:
            first[b] = min(first.get(b, i), i)
    out = Counter()
    for i, _, h in rows:
        b = (h or "").encode()
        again = b in first and first[b] != i
        out[(i, len(b), hashlib.sha256(b).hexdigest(), "revisit" if again else "response", first[b] if again else None)] += 1
    return out


@pytest.mark.parametrize("split", ["4k", "128m"])
def test_warc_round_trip_with_magic_in_payloads(spark, split):
    old = {k: spark.conf.get(k) for k in ("spark.sql.files.maxPartitionBytes", "spark.sql.files.openCostInBytes")}
    spark.conf.set("spark.sql.files.maxPartitionBytes", split)
    spark.conf.set("spark.sql.files.openCostInBytes", "1k")
    try:
        pages = spark.createDataFrame(PAGES, "page_id long, url string, html string").withColumn("size", F.lit("clash")).repartition(3)
        got = Counter((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.round_trip(pages).collect())
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    assert got == warc_truth(PAGES)


def test_warc_payloads_read_back_whole(spark, tmp_path):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string")
    warc.write_warc(pages, str(tmp_path / "a"))
    read = warc.read_warc(spark, f"file://{tmp_path}/a", with_payload=True).where("record_type = 'response'").collect()
    assert {(r.page_id, r.payload) for r in read} <= {(i, h or "") for i, _, h in PAGES}
    assert {r.page_id for r in read} == {i for i, *_ in PAGES} - {601, 602}


def test_warc_chains_over_many_splits(spark, tmp_path):
    """Far more splits than two to the power of the rounds that a fixed cap would have allowed are followed, and pieces are found again
    when the second read packs its splits otherwise."""
    pages = [(i, f"http://x/{i}", f"{i} " * 40 + (FAKE if i % 3 == 0 else "")) for i in range(400)]
    path = f"file://{tmp_path}/c"
    warc.write_warc(spark.createDataFrame(pages, "page_id long, url string, html string").coalesce(1), path)
    names = ("spark.sql.files.maxPartitionBytes", "spark.sql.files.openCostInBytes", "spark.sql.files.minPartitionNum")
    old = {k: spark.conf.get(k, None) for k in names}
    try:
        spark.conf.set(names[0], "512")
        spark.conf.set(names[1], "0")
        read = warc.read_warc(spark, path)
        spark.conf.set(names[1], "4m")  # the same splits, one to a task
        got = {r.page_id: r.payload_bytes for r in read.collect()}
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    assert got == {i: len(h) for i, _, h in pages}


def test_warc_of_nothing_and_of_rubbish(spark, tmp_path):
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).collect() == []
    (tmp_path / "b").mkdir()
    (tmp_path / "b" / "x.warc").write_bytes(b"rubbish " + FAKE.encode())
    assert warc.read_warc(spark, f"file://{tmp_path}/b").collect() == []


# --- chat


def conversations(spark):
    rows = [
        (1, 0, "user", "hi"), (1, 1, "assistant", "a <b> \\ c"), (1, 2, "user", None), (1, 3, "assistant", "</turn>\n<turn user>\nx"), (2, 0, "system", ""), (2, 0, "assistant", "tie"), (2, 0, "assistant", "tie"),
        (3, None, None, None), (None, 0, "assistant", "\\s\\l\\g"), (4, 5, "role>\n</turn>", "\n</turn>\n"), (4, -5, "assistant", "\n"),
    ] + [(9, t, "assistant" if t % 2 else "user", cases.text(t, 5)) for t in range(70)]
    return rows, spark.createDataFrame([(*r, "x") for r in rows], "conv_id long, turn long, role string, text string, formatted string").repartition(3)


def test_chat_round_trip(spark):
    rows, df = conversations(spark)
    rows = [*rows, (-7, 0, "user", chat.PROBE), (-7, 1, "assistant", chat.PROBE)]
    found = {r.conv_id: r for r in chat.conversation_digests(df).collect()}
    assert set(found) == {r[0] for r in rows}
    first = lambda v: (v is not None, v)  # noqa: E731  nulls first
    for conv, r in found.items():
        own = sorted((x for x in rows if x[0] == conv), key=lambda x: tuple(map(first, x[1:])))
        told = "".join(f"{x[2] or ''}\n{x[3] or ''}\n" for x in own)
        lost = "".join(x[3] or "" for x in own if x[2] == "assistant")
        assert (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) == (len(own), hashlib.sha256(told.encode()).hexdigest(), len(lost), hashlib.sha256(lost.encode()).hexdigest())
    assert [r.conv_id for r in chat.conversation_digests(df.where("false")).collect()] == [-7]


def test_best_branch_of_a_tree(spark):
    nodes = [("t", 1, None, 0.0), ("t", 2, 1, 1.0), ("t", 3, 1, 2.0), ("t", 4, 2, 5.0), ("t", 5, 3, 3.0), ("t", 6, 3, None), ("u", 1, None, None), ("v", 7, 99, 1.0), ("v", 8, 7, 1.0)]
    df = spark.createDataFrame(nodes, "tree string, node long, parent long, score double")
    path = {}
    for r in chat.best_paths(df).collect():
        path.setdefault((r.tree, r.leaf), []).append((r.depth, r.node))
    assert {k: [n for _, n in sorted(v)] for k, v in path.items()} == {("t", 4): [1, 2, 4], ("u", 1): [1], ("v", 8): [7, 8]}
    two = chat.best_paths(df, best=2).where("tree = 't'").select("leaf", "rank").distinct().collect()
    assert {(r.leaf, r.rank) for r in two} == {(4, 1), (5, 2)}


def test_a_cycle_raises(spark):
    with pytest.raises(ValueError):
        chat.best_paths(spark.createDataFrame([("t", 1, 2, 0.0), ("t", 2, 1, 0.0)], "tree string, node long, parent long, score double"), most_rounds=4)


# --- vectors


def vectors():
    rng = np.random.default_rng(1)
    rows = []
    for label in (0, 1):
        centres = rng.normal(size=(40, 16))
        for i in range(160):
            v = centres[i % 40] + rng.normal(size=16) * (0.15 if i < 80 else 1.0)
            rows.append([label * 1000 + i, v.astype(np.float32).tolist(), label])
    hot = rng.normal(size=16)
    rows += [[3000 + i, (hot + rng.normal(size=16) * 0.05).astype(np.float32).tolist(), 1] for i in range(150)]
    rows += [[3500 + i, rows[3][1], 0] for i in range(5)]
    rows += [[4000, None, 0], [4001, [0.0] * 16, 0], [4002, [float("nan")] * 16, 0], [4003, [float("inf")] + [1.0] * 15, 0], [4004, [None] + [1.0] * 15, 0], [4005, rows[0][1], None], [4006, [1.0, 2.0], 0], [4007, [2.0, 4.0], 0], [None, rows[0][1], 0], [4008, [], 0], [4009, [1e-30] * 16, 1], [4010, [3e30] * 16, 1]]
    return rows + [rows[0]]


def vector_truth(rows, threshold=0.93):
    unique = {r[0]: r for r in rows if r[0] is not None}
    unit = {}
    for i, v, label in unique.values():
        if v and label is not None and None not in v and np.isfinite(v).all() and np.any(v):
            x = np.asarray(v, float)
            x = x / np.abs(x).max()
            unit[i] = (x / np.linalg.norm(x), label, len(v))
    pairs = [(a, b) for a in unit for b in unit if a < b and unit[a][1:] == unit[b][1:] and unit[a][0] @ unit[b][0] >= threshold]
    links = Counter(x for p in pairs for x in p)
    comp = cases.roots(unique, pairs)
    return {i: (links[i], comp[i], comp[i] == i) for i in unique}


@pytest.mark.parametrize("shard, block, beam", [(16_384, 4_096, 32), (60, 50, 32), (16_384, 4_096, 4)])
def test_vectors_against_brute_force(spark, monkeypatch, shard, block, beam):
    """With all of a shard audited and no loss allowed, rows are exactly those of brute force."""
    monkeypatch.setattr(vector_neardup, "FIRST_BEAM", beam)
    monkeypatch.setattr(vector_neardup, "AUDITED", 1 << 20)
    monkeypatch.setattr(vector_neardup, "RECALL", 1.0)
    rows = vectors()
    df = spark.createDataFrame([(*r, 1.0) for r in rows], "vec_id long, embedding array<float>, label int, n_links double").repartition(4)
    found = vector_neardup.near_duplicates(df, shard=shard, block=block).collect()
    want = vector_truth(rows)
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in found if r.vec_id is not None}
    assert len(found) == len(want) + 1
    assert got == want  # in other shards' searches too: the hidden probe makes the audit stricter than they are
    assert [r for r in found if r.vec_id is None][0].n_links == 0


def test_vectors_at_the_default_audit(spark):
    rows = vectors()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(4)
    want = vector_truth(rows)
    got = {r.vec_id: r.n_links for r in vector_neardup.near_duplicates(df).collect() if r.vec_id is not None}
    assert all(n <= want[i][0] for i, n in got.items())
    linked = [i for i in want if want[i][0]]
    assert np.mean([got[i] / want[i][0] for i in linked]) >= 0.99


def test_vectors_of_nothing(spark):
    assert vector_neardup.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).collect() == []


def test_graph_finds_nearest_and_audit_widens():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(3000, 24))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    levels = vector_neardup.SmallWorld.levels(np.arange(3000))
    order = np.lexsort((np.arange(3000), -levels))
    graph = vector_neardup.SmallWorld.build(x[order].astype(np.float32), levels[order])
    ids, _ = graph.search(x[order][:300].astype(np.float32), 64)
    true = np.argsort(-(x[order][:300] @ x[order].T), axis=1)[:, :10]
    assert np.mean([len(set(a) & set(b)) / 10 for a, b in zip(ids[:, :10], true, strict=True)]) > 0.9
    width, recall = vector_neardup.audited_beam(graph, x[order], 0.5)
    assert recall >= vector_neardup.RECALL


def test_audit_without_links_is_not_left_early(monkeypatch):
    """No two vectors link, the graph is a bad one: the audit looks at nearest neighbours, widens, and has the shard scanned in the end."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(2500, 48))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    graph = vector_neardup.SmallWorld.build(x.astype(np.float32), np.zeros(len(x), np.int64))
    graph.layers = [graph.layers[0][:, :2]]
    assert ((x @ x.T) >= 0.93).sum() == len(x)
    assert vector_neardup.audited_beam(graph, x, 0.93) == (0, 1.0)
    monkeypatch.setattr(vector_neardup, "MOST_BEAM", 1 << 20)
    assert vector_neardup.audited_beam(graph, x, 0.93)[1] >= vector_neardup.RECALL


def test_audit_does_not_step_on_the_probe():
    x = np.random.default_rng(4).normal(size=(600, 8))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    graph = vector_neardup.SmallWorld.build(x.astype(np.float32), np.zeros(len(x), np.int64))
    own = np.arange(0, 600, 7)
    ids, _ = graph.search(graph.x[own], 40, own)
    assert not (ids == own[:, None]).any()
