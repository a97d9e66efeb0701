"""The whole pipeline against plain Python, on small tables with every awkward case."""

import hashlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from fairshare.llm import mixing, packing, queries
from tests.llm import cases
from tests.llm.test_documents import stats_truth


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("tables")
    rows = cases.documents() + [(300 + i, cases.text(400 + i, 60 + i * 9), "en", f"s{i % 4}") for i in range(40)]
    rows += [(400 + i, cases.text(800 + i, 70) + " " + cases.text(99, 80) + " " + cases.text(900 + i, 30), "fr", "s1") for i in range(6)]
    cases.frame(spark, rows).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i, *_ in rows if i is not None], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return str(path), rows


def long_runs(t, c):
    """Of the covered bytes those in runs with over 50 words."""
    out, a = [False] * len(c), 0
    while a < len(c):
        b = a
        while b < len(c) and c[b]:
            b += 1
        if len(t[a:b].split()) > 50:
            out[a:b] = [True] * (b - a)
        a = max(b, a + 1)
    return out


def plain(rows):
    """(doc_id, text, source) after the first four stages."""
    kept = []
    for i, t, lang, source in rows:
        n, _, _, _, again = stats_truth(t)
        if n >= 50 and 100 * again <= 50 * n:  # too few labels to reject anything more
            kept.append((i, t, source))
    sets = [(i, cases.shingles(t)) for i, t, _ in kept]
    pairs = [(a, b) for k, (a, s) in enumerate(sets) for b, u in sets[:k] if a is not None and b is not None and 100 * len(s & u) >= 75 * len(s | u)]
    comp = cases.roots({i for i, _ in sets if i is not None}, pairs)
    kept = [(i, t, s) for i, t, s in kept if i is None or comp[i] == i]
    texts = [t.encode() for _, t, _ in kept]
    cut = []
    for (i, _, s), t, c in zip(kept, texts, cases.covered(texts, 203), strict=True):
        c = long_runs(t, c)
        parts, at = [], 0
        for k in range(len(t) + 1):
            if k == len(t) or c[k] and not (k and c[k - 1]):
                parts.append(t[at:k].decode("utf-8", "ignore"))
            if k < len(t) and c[k]:
                at = k + 1
        cut.append((i, "".join(parts), s))
    names = sorted({s for *_, s in cut if s is not None}, key=str.encode) + [None] * any(s is None for *_, s in cut)
    sizes = {s: sum(len(cases.words(t)) for _, t, x in cut if x == s) for s in names}
    targets = dict(zip(names, mixing.water_fill([sizes[s] for s in names], [(3, 1, 2)[k % 3] for k in range(len(names))], 1.5 * sum(sizes.values()), 2), strict=True))
    out = Counter()
    for s in names:
        own = sorted(((hashlib.md5(f"17:{'null' if i is None else i}".encode()).hexdigest(), i if i is not None else -1, len(cases.words(t)), i, t) for i, t, x in cut if x == s), key=lambda r: r[:3])
        whole = int(targets[s] // sizes[s]) if sizes[s] else 0
        part, upto = targets[s] - whole * sizes[s], 0
        for _, _, n, i, t in own:
            upto += n
            more = n > 0 and upto - n < part and abs(upto - part) <= abs(upto - n - part)
            out[(i, t)] += whole + more if n or whole else 0
    return Counter({k: v for k, v in out.items() if v})


def test_pipeline_equals_plain_python(spark, folder):
    path, rows = folder
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.default_vocabulary())
    want = Counter()
    for (i, t), times in plain(rows).items():
        ids = np.array([*tokenizer.encode(t, add_special_tokens=False).ids, 2], "<u4")
        for k, (s, n) in enumerate(packing.pieces(len(ids), 1024)):
            want[(i, k, s, n)] += times
    found = corpus_pipeline.run(spark, path).collect()
    assert Counter((r.doc_id, r.piece, r.start, r.length) for r in found) == want
    fill = Counter()
    for r in found:
        fill[r.sequence_id] += r.length
    assert max(fill.values()) <= 1024


def test_stages_return_documents_columns(spark, folder):
    path, _ = folder
    docs = spark.read.parquet(f"{path}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "n-gram Jaccard join", "suffix-array dedup", "mixing sources to target weights", "best-fit packing"]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, path)
        assert out.columns == docs.columns and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema], name
        assert stage(spark, docs.where("false"), path).count() == 0
    assert corpus_pipeline.STAGES[-1][1](spark, docs.where("false"), path).count() == 0


NAMES = "_h _hh _id _doc _src _times _again _o _b _s _k _in _upto _source _whole _part _room _full _at _d _t _th th spans rest kept_text n_removed n_spans kept n_words component_id n_shingles chunk bucket blob piece start length ids_crc32 _rank _chunk _n size target times col key stratum label quality toxic base_failed id a b"


def test_stages_keep_columns_of_any_name(spark, folder):
    """Extra columns that bear the names used inside come back with their values."""
    path, rows = folder
    names = NAMES.split()
    held = [r for r in rows if r[0] is not None]
    extra = spark.read.parquet(f"{path}/documents.parquet").where("doc_id is not null").withColumns({c: F.concat(F.lit(f"{c}:"), F.col("doc_id").cast("string")) for c in names})
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, extra, path)
        assert out.columns == extra.columns, name
        found = out.collect()
        assert found and len(found) <= 2 * len(held), name
        assert all(r[c] == f"{c}:{r.doc_id}" for r in found for c in names), name
    assert corpus_pipeline.STAGES[-1][1](spark, extra, path).count() >= len(held)


def test_repeats_stage_takes_passages_of_over_fifty_words(spark, folder):
    """Passages of 51 words with under 400 bytes go; repeats of 50 words, and all else, stay."""
    path, _ = folder
    long, short = (" ".join(f"{chr(97 + (i * 7 + j) % 26)}{chr(97 + (i * 3) % 26)}{i % 10}e"[: 3 + i % 3] for i in range(n)) for j, n in ((0, 51), (5, 50)))
    assert 203 <= len(long) < 400
    rows = [(i, f"{cases.text(50 + i, 90)} {p} {cases.text(90 + i, 90)}") for p, ids in ((long, (1, 2, 3)), (short, (4, 5))) for i in ids] + [(6, cases.text(7, 300))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    out = {r.doc_id: r.text for r in corpus_pipeline.repeats_stage(spark, docs, path).collect()}
    for i, t in rows:
        assert (out[i] == t) if i > 3 else (long not in out[i] and len(out[i].split()) >= 179), i


def test_queries_equal_their_sql(spark, sf_dir):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "labels", "pages", "conversations", "embeddings"):
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    for name, sql in queries.oracle_sql().items():
        got = sorted(str(sorted(r.asDict().items())) for r in queries.queries()[name](spark, sf_dir).collect())
        cur = con.execute(sql)
        names = [c[0] for c in cur.description]
        assert got == sorted(str(sorted(zip(names, r, strict=True))) for r in cur.fetchall()), name


def test_eleven_queries_are_registered():
    import __spark_entry__

    names = [n for n in __spark_entry__.queries() if n.startswith("op") or n == "pipeline"]
    assert sorted(n.split("_")[0] for n in names) == sorted([*(f"op{k}" for k in range(1, 11)), "pipeline"])
