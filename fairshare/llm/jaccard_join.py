"""N-gram Jaccard join: prefixes in order of token frequency, with combinations of tokens where tokens are frequent.

A document's tokens are the 64-bit hashes of its distinct five-word shingles. Three steps find all links of at least the threshold:

1. Frequencies. Tasks cut their documents into chunks and send the tokens, dealt by hash into buckets, as packed arrays. A bucket
   counts its tokens and returns to each chunk those that more than one document has; only they can be shared.
2. Prefixes. Ordered from rare to frequent, two linked documents share a token of their first ``n - ceil(t n) + 1``, and two tokens
   of one more. A document whose prefix holds only tokens of its own links with nothing and goes no further. Documents
   with equal sets stand as one.
3. Candidates. Of each prefix token's documents one is a pivot that the others are compared with; this joins copies, however many.
   What it leaves open is settled by comparing all pairs that still lie in different components: on their first common token where
   it is rare, on it and a later token of the extended prefix where it is frequent. Only from ``long`` tokens on, where a document's
   combinations would not fit a row, frequent tokens stand alone. A token far down two documents' orders proposes nothing: with it as the first common one, too little would be
   left to have in common. Each candidate is verified on whole sets.

The components are those of all links; links inside a component need not all be listed.

Defined cases: null, empty and blank texts have an empty set and link with nothing; texts of fewer than five words have one shingle, the
whole sequence; rows with equal doc_id are one node, whichever their texts; a null doc_id links with nothing and its component is
null; texts are read whole, however long; an empty table gives no rows; further columns are left aside.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.llm.common import Scratch, components, release, saved, trimmed

NGRAM = 5
#: Documents of a chunk (their places fit a byte), bytes that are hashed at once, tokens that a bucket should have.
CHUNK_DOCS = 256
CHUNK_BYTES = 1 << 20
BUCKET_TOKENS = 300_000
#: Chunks of a bucket that one task reads at most; above, its chunks are dealt over several.
BUCKET_CHUNKS = 4_096
#: Tokens with more documents than this are frequent; documents of this many tokens or more are long.
FREQUENT = 48
LONG = 2048

_rng = np.random.default_rng(20240229)
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _rng.integers(1, 2**63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15 | 1
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers: list[np.ndarray] = []


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2^64."""
    if not _powers or len(_powers[0]) < n:
        inverse = pow(_BASE, -1, 2**64)
        _powers[:] = [np.concatenate([[np.uint64(1)], np.cumprod(np.full(n, np.uint64(b), np.uint64))]) for b in (_BASE, inverse)]
    return _powers[0], _powers[1]


def word_hashes(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and 64-bit hashes of the words of a byte array, A-Z lower-cased."""
    space = _SPACE[raw]
    edge = np.diff(np.concatenate([[True], space, [True]]).astype(np.int8))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    up, down = _power_tables(len(raw) + 1)
    sums = np.concatenate([[np.uint64(0)], np.cumsum(_BYTE[_LOWER[raw]] * up[: len(raw)], dtype=np.uint64)])
    return starts, _mixed((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def shingle_sets(texts: list[bytes], size: int = NGRAM) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    out: list[np.ndarray] = []
    at = 0
    while at < len(texts):
        end, total = at, 0
        while end < len(texts) and (end == at or total + len(texts[end]) < CHUNK_BYTES):
            total += len(texts[end]) + 1
            end += 1
        raw = np.frombuffer(b" ".join(texts[at:end]), np.uint8)
        starts, words = word_hashes(raw)
        bounds = np.searchsorted(starts, np.cumsum([0, *(len(t) + 1 for t in texts[at:end])]))
        rolled = np.zeros(max(0, len(words) - size + 1), np.uint64)
        for k in range(size):
            rolled += words[k : k + len(rolled)] * _PLACE[k]
        rolled = _mixed(rolled)
        for a, b in zip(bounds[:-1], bounds[1:], strict=True):
            if b - a >= size:
                out.append(np.unique(rolled[a : b - size + 1]))
            elif b > a:
                out.append(_mixed(np.array([(words[a:b] * _PLACE[8 : 8 + b - a]).sum(dtype=np.uint64) + np.uint64(b - a)], np.uint64)))
            else:
                out.append(np.zeros(0, np.uint64))
        at = end
    return out


def _send(buckets: int, ngram: int):
    """Documents to packed rows: chunk, bucket (-1: the chunk's own list of documents), blob."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, chunk = TaskContext.get().partitionId() << 32, 0
        for batch in batches:
            for at in range(0, batch.num_rows, CHUNK_DOCS):
                piece = batch.slice(at, CHUNK_DOCS)
                sets = shingle_sets([t or b"" for t in piece.column(1).to_pylist()], ngram)
                ids = piece.column(0).to_numpy(zero_copy_only=False)
                sizes = np.array([len(s) for s in sets], np.int64)
                keys = np.array([[s.sum(dtype=np.uint64), _mixed(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64)] for s in sets], np.uint64)
                meta = np.concatenate([ids.astype("<i8").view("<u8"), sizes.astype("<u8"), keys[:, 0], keys[:, 1]]).tobytes()
                names, blobs = [-1], [meta]
                if sizes.sum():
                    tokens = np.concatenate(sets)
                    docs = np.repeat(np.arange(len(sets), dtype=np.uint8), sizes)
                    place = ((tokens >> np.uint64(32)) % np.uint64(buckets)).astype(np.int64)
                    order = np.argsort(place, kind="stable")
                    tail, docs, place = tokens[order].astype("<u8"), docs[order], place[order]
                    cuts = np.flatnonzero(np.diff(place)) + 1
                    for a, b in zip([0, *cuts], [*cuts, len(place)], strict=True):
                        names.append(int(place[a]))
                        blobs.append(docs[a:b].tobytes() + tail[a:b].tobytes())
                yield pa.RecordBatch.from_arrays([pa.array([part | chunk] * len(names), pa.int64()), pa.array(names, pa.int64()), pa.array(blobs, pa.binary())], names=["chunk", "bucket", "blob"])
                chunk += 1

    return run


def _opened(table: pa.Table) -> tuple[list[int], np.ndarray, np.ndarray, np.ndarray]:
    """The blobs of one bucket: chunks, where each ends, and of all tokens the places of their documents and their hashes."""
    blobs = table.column("blob").to_pylist()
    n = [len(b) // 9 for b in blobs]
    docs = np.concatenate([np.zeros(0, np.uint8), *(np.frombuffer(b, np.uint8, k) for b, k in zip(blobs, n, strict=True))])
    tails = np.concatenate([np.zeros(0, np.uint64), *(np.frombuffer(b, "<u8", k, k) for b, k in zip(blobs, n, strict=True))])
    return table.column("chunk").to_pylist(), np.cumsum([0, *n]), docs, tails


def _kind(often: np.ndarray) -> np.ndarray:
    """The class of a frequency: eighths of its binary logarithm."""
    return np.minimum(255, 8 * np.log2(np.maximum(often, 1))).astype(np.uint8)


def _returned(bucket: int, chunks: list[int], ends: np.ndarray, docs: np.ndarray, tails: np.ndarray, keep: np.ndarray, kind: np.ndarray) -> pa.Table:
    out = [(c, docs[a:b][keep[a:b]].tobytes() + kind[a:b][keep[a:b]].tobytes() + tails[a:b][keep[a:b]].tobytes()) for c, a, b in zip(chunks, ends[:-1], ends[1:], strict=True) if keep[a:b].any()]
    return pa.table({"chunk": pa.array([c for c, _ in out], pa.int64()), "bucket": pa.array([bucket] * len(out), pa.int64()), "blob": pa.array([x for _, x in out], pa.binary())})


def _count(table: pa.Table) -> pa.Table:
    """One bucket: to each chunk its tokens that more than one document has, with a class of their frequency."""
    bucket = table.column("bucket")[0].as_py()
    if bucket < 0:
        return table.select(["chunk", "bucket", "blob"])
    chunks, ends, docs, tails = _opened(table)
    _, back, often = np.unique(tails, return_inverse=True, return_counts=True)
    often = often[back]
    return _returned(bucket, chunks, ends, docs, tails, often > 1, _kind(often))


def _count_part(table: pa.Table) -> pa.Table:
    """One bucket's tokens of some chunks: each once, with its frequency among them."""
    _, _, _, tails = _opened(table)
    seen, often = np.unique(tails, return_counts=True)
    return pa.table({"bucket": table.column("bucket").slice(0, 1), "blob": pa.array([seen.tobytes() + often.astype("<u4").tobytes()], pa.binary())})


def _count_whole(table: pa.Table) -> pa.Table:
    """One bucket's frequencies over all parts: the tokens that more than one document has, and their classes."""
    blobs = table.column("blob").to_pylist()
    tails = np.concatenate([np.frombuffer(b, "<u8", len(b) // 12) for b in blobs])
    often = np.concatenate([np.frombuffer(b, "<u4", len(b) // 12, len(b) // 12 * 8) for b in blobs])
    seen, back = np.unique(tails, return_inverse=True)
    total = np.bincount(back, weights=often, minlength=len(seen))
    keep = total > 1
    return pa.table({"bucket": table.column("bucket").slice(0, 1), "blob": pa.array([seen[keep].tobytes() + _kind(total[keep]).tobytes()], pa.binary())})


def _look_up(asked: pa.Table, known: pa.Table) -> pa.Table:
    """The same answer as :func:`_count` for some chunks of a bucket, from the bucket's frequencies."""
    chunks, ends, docs, tails = _opened(asked)
    blob = known.column("blob")[0].as_py() if known.num_rows else b""
    seen, kinds = np.frombuffer(blob, "<u8", len(blob) // 9), np.frombuffer(blob, np.uint8, len(blob) // 9, len(blob) // 9 * 8)
    at = np.minimum(np.searchsorted(seen, tails), max(0, len(seen) - 1))
    keep = seen[at] == tails if len(seen) else np.zeros(len(tails), bool)
    return _returned(asked.column("bucket")[0].as_py() if asked.num_rows else 0, chunks, ends, docs, tails, keep, kinds[at] if len(seen) else np.zeros(len(tails), np.uint8))


def _frequencies(sent: DataFrame, parts: int, scratch: Scratch) -> DataFrame:
    """To each chunk the tokens that more than one document has. With ``parts`` above 1 a bucket's chunks are dealt over so many
    tasks, which count on their own before the counts meet, so that a token of a third of all documents fills no task."""
    fields = "chunk bigint, bucket bigint, blob binary"
    if parts == 1:
        # lists of documents are dealt over negative keys; they pass through
        dealt = sent.withColumn("key", F.when(F.col("bucket") < 0, -1 - F.pmod(F.xxhash64("chunk"), F.lit(4096))).otherwise(F.col("bucket")))
        return dealt.groupBy("key").applyInArrow(lambda t: _count(t), fields)
    written = scratch.saved(sent, "sent").withColumn("part", F.pmod(F.xxhash64("chunk"), F.lit(parts)))
    tokens = written.where("bucket >= 0")
    some = tokens.groupBy("bucket", "part").applyInArrow(lambda t: _count_part(t), "bucket bigint, blob binary")
    whole = scratch.saved(some.groupBy("bucket").applyInArrow(lambda t: _count_whole(t), "bucket bigint, blob binary"), "frequencies")
    spread = whole.withColumn("part", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(parts - 1).cast("bigint"))))
    answers = tokens.groupBy("bucket", "part").cogroup(spread.groupBy("bucket", "part")).applyInArrow(lambda a, k: _look_up(a, k), fields)
    return answers.unionByName(written.where("bucket < 0").select("chunk", "bucket", "blob"))


def least_overlap(n: np.ndarray | int, percent: int):
    return -(-percent * n // 100)


def _prefixes(percent: int):
    def run(table: pa.Table) -> pa.Table:
        """One chunk: each document with its prefix (null: it links with nothing) and the tokens it may share."""
        names = table.column("bucket").to_pylist()
        blobs = table.column("blob").to_pylist()
        meta = np.frombuffer(blobs[names.index(-1)], "<u8").reshape(4, -1)
        ids, sizes = meta[0].view("<i8"), meta[1].astype(np.int64)
        docs, kinds, tokens = [np.zeros(0, np.uint8)], [np.zeros(0, np.uint8)], [np.zeros(0, np.uint64)]
        for name, blob in zip(names, blobs, strict=True):
            if name >= 0:
                k = len(blob) // 10
                docs.append(np.frombuffer(blob, np.uint8, k))
                kinds.append(np.frombuffer(blob, np.uint8, k, k))
                tokens.append(np.frombuffer(blob, "<u8", k, 2 * k))
        d, c, t = np.concatenate(docs), np.concatenate(kinds), np.concatenate(tokens)
        order = np.lexsort((t, c, d))
        d, t = d[order], t[order]
        bounds = np.searchsorted(d, np.arange(len(ids) + 1))
        prefix: list[np.ndarray | None] = []
        shared: list[bytes | None] = []
        firsts, owns = np.zeros(len(ids), np.int32), np.zeros(len(ids), np.int64)
        for k, (a, b) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
            n = int(sizes[k])
            own = n - (b - a)
            p = n - least_overlap(n, percent) + 1
            if n == 0 or own >= p:
                prefix.append(None)
                shared.append(None)
            else:
                firsts[k], owns[k] = p - own, own
                prefix.append(t[a : min(b, a + p - own + 1)].view(np.int64))
                shared.append(np.sort(t[a:b]).tobytes())
        return pa.table({"doc_id": pa.array(ids), "n": pa.array(sizes), "h1": pa.array(meta[2].view("<i8")), "h2": pa.array(meta[3].view("<i8")), "first": pa.array(firsts), "own": pa.array(owns), "prefix": pa.array(prefix, pa.list_(pa.int64())), "shared": pa.array(shared, pa.binary())})

    return run


def _verify(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, na, nb = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
            keep = np.zeros(len(a), bool)
            for k in range(len(a)):
                x, y = np.frombuffer(batch.column(4)[k].as_buffer(), "<u8"), np.frombuffer(batch.column(5)[k].as_buffer(), "<u8")
                both = np.sort(np.concatenate([x, y]), kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep[k] = 100 * common >= percent * (int(na[k]) + int(nb[k]) - common)
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), batch.column(6), batch.column(7), pa.array(keep)], names=["a", "b", "ca", "cb", "linked"])

    return run


def _links(pairs: DataFrame, sets: DataFrame, percent: int, scratch: Scratch) -> DataFrame:
    """The verdict on each pair (a, b): the set of b travels to a's; a's is shuffled once."""
    right = sets.select(F.col("doc_id").alias("b"), F.col("shared").alias("tb"))
    left = sets.select(F.col("doc_id").alias("a"), F.col("shared").alias("ta"))
    both = pairs.join(right, "b").join(left, "a").select("a", "b", "na", "nb", "ta", "tb", "ca", "cb")
    return scratch.saved(both.mapInArrow(trimmed(_verify(percent)), "a bigint, b bigint, ca bigint, cb bigint, linked boolean"), "links")


def jaccard_components(docs: DataFrame, percent: int = 75, ngram: int = NGRAM, bucket_tokens: int = BUCKET_TOKENS, bucket_chunks: int = BUCKET_CHUNKS, frequent: int = FREQUENT, long: int = LONG) -> DataFrame:
    """doc_id, n_shingles, component_id per document; a link is a Jaccard similarity of at least ``percent`` hundredths."""
    known = docs.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("text"))
    total, count = known.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)), F.count(F.lit(1))).first()
    buckets = max(16, min(2**30, total // 6 // bucket_tokens + 1))
    parts = max(1, -(-count // CHUNK_DOCS // bucket_chunks))
    scratch = Scratch()
    sent = known.mapInArrow(trimmed(_send(buckets, ngram)), "chunk bigint, bucket bigint, blob binary")
    counted = saved(_frequencies(sent, parts, scratch), "counted")
    found = scratch.saved(counted.groupBy("chunk").applyInArrow(_prefixes(percent), "doc_id bigint, n bigint, h1 bigint, h2 bigint, first int, own bigint, prefix array<bigint>, shared binary"), "prefixes")
    release(counted)
    # equal sets stand as one, by their smallest id; so do rows of one id
    same = scratch.saved(found.where("n > 0").groupBy("h1", "h2", "n").agg(F.min("doc_id").alias("rep")), "same")  # written: its joins may split hot sets
    member = scratch.saved(found.where("n > 0").select("doc_id", "n", "h1", "h2").join(same, ["h1", "h2", "n"]).select("doc_id", "rep"), "members")
    alike = member.where("doc_id != rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    sets = scratch.saved(found.where("prefix is not null").join(same.select("h1", "h2", "n", F.col("rep").alias("doc_id")), ["h1", "h2", "n", "doc_id"], "left_semi").dropDuplicates(["h1", "h2", "n"]).select("doc_id", "n", "first", "own", "prefix", "shared"), "sets")
    tokens = sets.select("doc_id", "n", "first", "own", F.posexplode("prefix").alias("pos", "token"))
    sizes = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    postings = scratch.saved(tokens.join(sizes, "token").select("token", "size", "doc_id", "n", (F.col("n") - F.col("own") - F.col("pos")).alias("left"), (F.col("pos") < F.col("first")).alias("plain")), "postings")

    fits = lambda x, y: 100 * F.least(x, y) >= percent * F.greatest(x, y)
    def settled(pairs: DataFrame, tried: DataFrame | None) -> DataFrame:
        """The verdicts on pairs of documents in different components that were not compared yet."""
        new = pairs.where((F.col("a") < F.col("b")) & (F.col("ca") != F.col("cb")) & fits(F.col("na"), F.col("nb"))).groupBy("a", "b").agg(F.min("na").alias("na"), F.min("nb").alias("nb"), F.min("ca").alias("ca"), F.min("cb").alias("cb"))
        if tried is not None:
            new = new.join(tried.select("a", "b"), ["a", "b"], "left_anti")
        return _links(scratch.saved(new, "pairs"), sets, percent, scratch)

    plain = postings.where("plain")
    pivots = plain.groupBy("token").agg(F.min(F.struct("doc_id", "n", "left")).alias("p"))
    first = settled(plain.join(pivots, "token").where((100 + percent) * F.least("left", "p.left") >= percent * (F.col("n") + F.col("p.n"))).select(F.col("p.doc_id").alias("a"), F.col("doc_id").alias("b"), F.col("p.n").alias("na"), F.col("n").alias("nb"), F.col("p.doc_id").alias("ca"), F.col("doc_id").alias("cb")), None)
    group = components(first.where("linked").select("a", "b").unionByName(alike), scratch=scratch)
    placed = scratch.saved(postings.join(group.select(F.col("id").alias("doc_id"), F.col("component")), "doc_id", "left").withColumn("comp", F.coalesce("component", "doc_id")).drop("component"), "placed")
    last = settled(_rest(placed, frequent, long, percent, scratch), first)
    # what the rest links are components: join those, and carry their ids over
    over = scratch.saved(components(last.where("linked").select(F.col("ca").alias("a"), F.col("cb").alias("b")), scratch=scratch), "over")
    moved = group.select("id", "component").join(over.select(F.col("id").alias("_c"), F.col("component").alias("_to")), F.col("component") == F.col("_c"), "left").select("id", F.coalesce("_to", "component").alias("component"))
    alone = over.join(group.select("id"), "id", "left_anti").select("id", "component")
    group = moved.unionByName(alone)
    result = saved(found.select("doc_id", F.col("n").alias("n_shingles")).join(group.select(F.col("id"), F.col("component")), F.col("doc_id") == F.col("id"), "left").select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id")), "classes")
    scratch.release()
    unknown = docs.where(F.col("doc_id").isNull())
    if unknown.isEmpty():
        return result
    none = unknown.select(F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("text")).mapInArrow(_sizes(ngram), "n_shingles bigint")
    return result.unionByName(none.select(F.lit(None).cast("long").alias("doc_id"), "n_shingles", F.lit(None).cast("long").alias("component_id")))


def _sizes(ngram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([len(s) for s in shingle_sets(batch.column(0).to_pylist(), ngram)], pa.int64())], names=["n_shingles"])

    return run


def _rest(here: DataFrame, frequent: int, long: int, percent: int, scratch: Scratch) -> DataFrame:
    """All pairs of documents in different components that can still be linked: those whose first common token is a rare one of the
    prefix, or a frequent one together with any later token of the extended prefix, or, if one of them is long, a frequent one."""

    def joined(rows: DataFrame, key: str) -> DataFrame:
        open_ = rows.groupBy(key).agg(F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 != c1").select(key)
        held = rows.join(open_, key)
        x, y = held.select(key, *[F.col(c).alias(f"{c}_a") for c in ("doc_id", "n", "comp", "left")]), held.select(F.col(key).alias("_k"), *[F.col(c).alias(f"{c}_b") for c in ("doc_id", "n", "comp", "left")])
        near = (F.col("doc_id_a") < F.col("doc_id_b")) & (F.col("comp_a") != F.col("comp_b")) & (100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b"))
        # where this is the first common token, no more than what is left from here on can be common
        enough = (100 + percent) * F.least("left_a", "left_b") >= percent * (F.col("n_a") + F.col("n_b"))
        return x.join(y, (F.col(key) == F.col("_k")) & near & enough).select(F.col("doc_id_a").alias("a"), F.col("doc_id_b").alias("b"), F.col("n_a").alias("na"), F.col("n_b").alias("nb"), F.col("comp_a").alias("ca"), F.col("comp_b").alias("cb")).distinct()

    rare = joined(here.where(F.col("plain") & (F.col("size") <= frequent)).select("token", "doc_id", "n", "comp", "left"), "token")
    # the first of two tokens is a frequent one of the prefix; the second any later one, for it may be rare in prefixes though more documents have it
    short = here.where(F.col("n") < long)
    heads = short.where(F.col("plain") & (F.col("size") > frequent))
    open_ = heads.groupBy("token").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 != c1").select("token")  # others only meet their own component
    heads = scratch.saved(heads.join(open_, "token", "left_semi").select("doc_id", "token", F.lit(True).alias("head")), "heads")
    some = short.join(heads.select("doc_id").distinct(), "doc_id", "left_semi").join(heads, ["doc_id", "token"], "left").withColumn("head", F.coalesce("head", F.lit(False)))
    lists = some.groupBy("doc_id", "n", "comp").agg(F.sort_array(F.collect_list(F.struct("left", "token", "head")), asc=False).alias("ts"))  # at most the extended prefix
    pair = F.flatten(F.transform("ts", lambda t, i: F.transform(F.slice("ts", i + 2, F.when(t["head"], F.size("ts")).otherwise(0)), lambda u: F.struct(F.xxhash64(t["token"], u["token"]).alias("combination"), t["left"].alias("left")))))
    combined = joined(lists.select(F.explode(pair).alias("x"), "doc_id", "n", "comp").select("x.combination", "x.left", "doc_id", "n", "comp"), "combination")
    singles = joined(here.where((F.col("size") > frequent) & F.col("plain") & (100 * F.col("n") >= percent * long)).select("token", "doc_id", "n", "comp", "left"), "token")
    return rare.unionByName(combined).unionByName(singles)
