"""Removing long repeats with a run-length index: which bytes lie in a string of ``LENGTH`` bytes that starts anywhere else too.

1. Every window of ``LENGTH`` bytes has an anchor, its least hash of ``GRAM`` bytes (the leftmost of equals). Equal windows have equal anchors at
   equal places, so only windows of one anchor need to meet. Consecutive windows of one anchor form a stretch; tasks send a
   stretch as a few numbers, with a hash of its text.
2. Stretches with equal texts are repeats as a whole, however many there are; nothing but their number is gathered.
3. Stretches that share an anchor but differ are repeats in part. One of each kind is put into the index of its bucket: the
   suffixes' order gives a Burrows-Wheeler transform, of which the runs are kept, with the text positions at the runs' ends and the
   match lengths there. Streaming over the text, a position's matching statistic is the last sample's length less the
   distance to it, towards the suffix before and the suffix after; where it reaches ``LENGTH``, a repeat starts. Anchors with very many kinds
   would make one bucket too large; their windows are counted by hash instead, each on its own.

Hashes have 64 bits. Defined cases: null text is empty; texts under ``LENGTH`` bytes keep all; matches never cross documents; repeated rows are
documents of their own (each is removed as a repeat of the other); overlaps within a document count; rows with equal doc_id and
different texts are kept apart; an empty table gives no rows; further columns are left aside. No text is cut short: very long ones are
read in segments that overlap.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.llm.common import Scratch, saved, trimmed

LENGTH = 400
GRAM = 64
#: A passage of over 50 words, and the bytes it has at least where words have three letters on average.
PASSAGE_WORDS = 51
PASSAGE_BYTES = 4 * PASSAGE_WORDS - 1
PASSAGE_GRAM = 48
SEGMENT = 1 << 20
#: Text that a bucket's index should have, and kinds of stretches from which an anchor counts as very common.
BUCKET_BYTES = 1_000_000
COMMON = 20_000

_BYTE = np.random.default_rng(20240301).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0xD1342543DE82EF95
_tables: list[np.ndarray] = []


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _tables or len(_tables[0]) < n:
        inverse = pow(_BASE, -1, 2**64)
        _tables[:] = [np.concatenate([[np.uint64(1)], np.cumprod(np.full(n, np.uint64(b), np.uint64))]) for b in (_BASE, inverse)]
    return _tables[0], _tables[1]


def _sums(raw: np.ndarray) -> np.ndarray:
    up, _ = _powers(SEGMENT + 2 * LENGTH)
    return np.concatenate([[np.uint64(0)], np.cumsum(_BYTE[raw] * up[: len(raw)], dtype=np.uint64)])


def stretches(raw: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> list[tuple[np.ndarray, ...]]:
    """Per segment: anchors, their places in the first window, numbers of windows, hashes of the texts, starts."""
    out = []
    for at in range(0, len(raw) - length + 1, SEGMENT):
        seg = raw[at : at + SEGMENT + length - 1]
        sums, (_, down) = _sums(seg), _powers(SEGMENT + 2 * LENGTH)
        grams = _mixed((sums[gram:] - sums[:-gram]) * down[: len(seg) - gram + 1])
        width, n = length - gram + 1, len(seg) - length + 1
        low = np.uint64((1 << 24) - 1)
        keys = np.full(-(-len(grams) // width) * width, np.uint64(2**64 - 1))
        keys[: len(grams)] = grams & ~low | np.arange(len(grams), dtype=np.uint64)
        keys = keys.reshape(-1, width)
        ahead = np.minimum.accumulate(keys, axis=1).ravel()
        back = np.minimum.accumulate(keys[:, ::-1], axis=1)[:, ::-1].ravel()
        place = (np.minimum(back[:n], ahead[width - 1 : width - 1 + n]) & low).astype(np.int64)
        cut = np.flatnonzero(np.diff(place)) + 1
        lo, hi = np.concatenate([[0], cut]), np.concatenate([cut, [n]])
        text = _mixed((sums[hi - 1 + length] - sums[lo]) * down[lo])
        out.append((grams[place[lo]], place[lo] - lo, hi - lo, text, lo + at))
    return out


def _send(length: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                rows: list[list[np.ndarray]] = [[np.zeros(0, np.int64)] for _ in range(6)]
                for k, text in enumerate(part.column(2)):
                    raw = np.frombuffer(text.as_buffer(), np.uint8)
                    for found in stretches(raw, length, gram) if len(raw) >= length else ():
                        for column, x in zip(rows, (*found, np.full(len(found[0]), k)), strict=True):
                            column.append(x.view(np.int64))
                a, off, n, h, lo, row = (np.concatenate(c) for c in rows)
                taken = pa.array(row)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(off.astype(np.int32)), pa.array(n.astype(np.int32)), pa.array(h), part.column(0).take(taken), part.column(1).take(taken), pa.array(lo)], names=["anchor", "off", "n", "h", "doc_id", "th", "lo"])

    return run


def _first_keys(text: np.ndarray) -> np.ndarray:
    """Keys of the first four symbols of each suffix; where its string ends before, the string's number makes it unique."""
    n = len(text)
    ends = np.flatnonzero(text == 0)
    string = np.searchsorted(ends, np.arange(n)).astype(np.uint64)
    left = np.append(ends, n)[string.astype(np.int64)] - np.arange(n)  # symbols before the string's end
    symbols = np.append(text, np.zeros(4, text.dtype))
    key = np.zeros(n, np.uint64)
    for k in range(4):
        key <<= np.uint64(9)
        key |= np.where(left > k, symbols[k : k + n], 0).astype(np.uint64)
    key <<= np.uint64(27)
    key |= np.where(left < 4, string + np.uint64(1), np.uint64(0))
    return key


def suffix_order(text: np.ndarray) -> np.ndarray:
    """The starts of all suffixes in order, by doubling. Symbols are below 512; each 0 ends a string and is a symbol of its own."""
    n, known = len(text), 4
    key = _first_keys(text)
    while True:
        order = np.argsort(key)
        key = key[order]
        rank = np.empty(n, np.uint32)
        rank[order] = np.concatenate([np.zeros(1, np.uint32), np.cumsum(key[1:] != key[:-1], dtype=np.uint32)])
        if rank[order[-1]] == n - 1:
            return order
        key = rank.astype(np.uint64) << np.uint64(32)
        if known < n:
            key[: n - known] |= rank[known:] + np.uint32(1)
        known *= 2


def common_length(text: np.ndarray, i: np.ndarray, j: np.ndarray, most: int, block: int = 1 << 16) -> np.ndarray:
    """The lengths of the common prefixes of the suffixes at ``i`` and ``j``, up to ``most``; a 0 equals nothing."""
    n, step = len(text), 16
    ahead = np.arange(step)
    out = np.zeros(len(i), np.int64)
    for at in range(0, len(i), block):
        x, y, got = i[at : at + block], j[at : at + block], out[at : at + block]
        alive = np.arange(len(x))
        for _ in range(0, most, step):
            p, q = (x[alive] + got[alive])[:, None] + ahead, (y[alive] + got[alive])[:, None] + ahead
            a, b = text[np.minimum(p, n - 1)], text[np.minimum(q, n - 1)]
            same = (a == b) & (a != 0) & (p < n) & (q < n)
            more = np.where(same.all(1), step, same.argmin(1))
            got[alive] += more
            alive = alive[more == step]
            if not len(alive):
                break
    return out


class RunLengthIndex:
    """A run-compressed Burrows-Wheeler transform: a symbol and a length per run, and samples at both ends of each run."""

    def __init__(self, text: np.ndarray, depth: int) -> None:
        """``text`` is strings that end in 0; match lengths go up to ``depth``."""
        order = suffix_order(text)
        last = text[order - 1].astype(np.int32)
        last[order == 0] = -1
        edge = np.concatenate([[True], (last[1:] != last[:-1]) | (last[1:] == 0), [True]])
        heads, ends = np.flatnonzero(edge[:-1]), np.flatnonzero(edge[1:])
        self.size = len(text)
        self.symbols, self.lengths = last[heads], ends - heads + 1
        before = np.where(heads > 0, order[heads - 1], 0)
        after = np.where(ends < len(order) - 1, order[np.minimum(ends + 1, len(order) - 1)], 0)
        self.head_samples = self._sample(text, order[heads], before, heads > 0, depth)
        self.end_samples = self._sample(text, order[ends], after, ends < len(order) - 1, depth)

    @staticmethod
    def _sample(text: np.ndarray, at: np.ndarray, other: np.ndarray, has: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
        length = np.zeros(len(at), np.int64)
        length[has] = common_length(text, at[has], other[has], depth)
        order = np.argsort(at)
        return at[order], length[order]

    def matching_statistics(self) -> np.ndarray:
        """For each position the longest match that starts elsewhere: a sample's length shrinks by one per byte until the next."""
        best = np.zeros(self.size, np.int64)
        for at, length in (self.head_samples, self.end_samples):
            spread = np.diff(np.concatenate([at, [self.size]]))
            values = np.repeat(length + at, spread)
            best[at[0] :] = np.maximum(best[at[0] :], values - np.arange(at[0], self.size))
        return best


def _spans(hits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.diff(np.concatenate([[0], hits.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def _indexed(length: int):
    def run(table: pa.Table) -> pa.Table:
        """One bucket's kinds of stretches: where windows of the kinds that occur once start elsewhere too."""
        n, times, lo = (table.column(c).to_numpy() for c in ("n", "times", "lo"))
        keys = list(zip(*(table.column(c).to_pylist() for c in ("anchor", "off", "n", "h")), strict=True))
        first = {k: i for i, k in reversed(list(enumerate(keys)))}
        rows = sorted(first.values())
        texts = [np.frombuffer(table.column("text")[i].as_buffer(), np.uint8).astype(np.uint16) + 1 for i in rows]
        starts = np.cumsum([0, *(len(t) + 1 for t in texts)])
        text = np.zeros(starts[-1], np.uint16)
        for s, t in zip(starts, texts, strict=False):
            text[s : s + len(t)] = t
        longest = RunLengthIndex(text, 4 * length).matching_statistics()
        out: list[tuple[int, int, int]] = []
        for s, i in zip(starts, rows, strict=False):
            if times[i] == 1:
                for a, b in zip(*_spans(longest[s : s + n[i]] >= length), strict=True):
                    out.append((i, lo[i] + a, lo[i] + b - 1 + length))
        took = pa.array([i for i, _, _ in out], pa.int64())
        return pa.table({"doc_id": table.column("doc_id").take(took), "th": table.column("th").take(took), "start": pa.array([int(a) for _, a, _ in out], pa.int64()), "stop": pa.array([int(b) for _, _, b in out], pa.int64())})

    return run


def _cut(length: int):
    """A document's wanted stretches, with their texts; of very common anchors the windows' hashes instead."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                raw = batch.column(2)[k].as_buffer()
                want = batch.column(3)[k].as_py()
                names = ("anchor", "off", "n", "h", "lo", "times", "common")
                columns = {c: [x[c] for x in want] for c in names}
                texts = [None if x["common"] else raw[x["lo"] : x["lo"] + x["n"] - 1 + length].to_pybytes() for x in want]
                hashes = [_window_hashes(np.frombuffer(raw, np.uint8)[x["lo"] : x["lo"] + x["n"] - 1 + length], length) if x["common"] else None for x in want]
                m = len(want)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([batch.column(0)[k].as_py()] * m, batch.schema.field(0).type), pa.array([batch.column(1)[k].as_py()] * m, pa.int64()), *[pa.array(columns[c], t) for c, t in zip(names, (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_()), strict=True)], pa.array(texts, pa.binary()), pa.array(hashes, pa.list_(pa.int64()))],
                    names=["doc_id", "th", *names, "text", "windows"],
                )

    return run


def _window_hashes(raw: np.ndarray, length: int) -> np.ndarray:
    sums, (_, down) = _sums(raw), _powers(SEGMENT + 2 * LENGTH)
    return _mixed((sums[length:] - sums[:-length]) * down[: len(raw) - length + 1]).view(np.int64)


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, bucket_bytes: int = BUCKET_BYTES, common: int = COMMON) -> DataFrame:
    """doc_id, th (xxhash64 of the text), spans (start, stop; sorted, not merged) of the documents with repeats. ``docs``: doc_id, th, text (binary)."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    columns = docs.select("doc_id", "th", "text")
    scratch = Scratch()
    runs = scratch.saved(columns.mapInArrow(trimmed(_send(length, gram)), f"anchor bigint, off int, n int, h bigint, doc_id {kind}, th bigint, lo bigint"), "runs")
    kinds = runs.groupBy("anchor", "off", "n", "h").agg(F.count(F.lit(1)).alias("times"), F.min(F.struct("doc_id", "th", "lo")).alias("at"))
    kinds = scratch.saved(kinds, "kinds")
    per = kinds.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1")
    mixed = scratch.saved(kinds.join(per, "anchor").select("anchor", "off", "n", "h", "times", "at.*", (F.col("kinds") > common).alias("common")), "mixed")
    whole = runs.join(kinds.where("times > 1").select("anchor", "off", "n", "h"), ["anchor", "off", "n", "h"], "left_semi").select("doc_id", "th", F.col("lo").alias("start"), (F.col("lo") + F.col("n") - 1 + length).alias("stop"))
    wanted = mixed.groupBy("doc_id", "th").agg(F.collect_list(F.struct("anchor", "off", "n", "h", "lo", "times", "common")).alias("want"))  # of one document
    want = wanted.select(F.col("doc_id").alias("_d"), F.col("th").alias("_t"), "want")
    fetched = columns.join(want, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("th") == F.col("_t"))).select("doc_id", "th", "text", "want")
    fields = f"doc_id {kind}, th bigint, anchor bigint, off int, n int, h bigint, lo bigint, times bigint, common boolean, text binary, windows array<bigint>"
    cut = scratch.saved(fetched.mapInArrow(trimmed(_cut(length)), fields), "cut")
    total = cut.where("not common").agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(1, total // bucket_bytes)
    bucket = F.pmod(F.xxhash64("anchor"), F.lit(buckets))
    some = cut.where("not common").drop("windows", "common").withColumn("bucket", bucket).groupBy("bucket").applyInArrow(lambda t: _indexed(length)(t), f"doc_id {kind}, th bigint, start bigint, stop bigint")
    each = cut.where("common").dropDuplicates(["anchor", "off", "n", "h"]).select("anchor", "doc_id", "th", "lo", "times", "off", F.posexplode("windows").alias("k", "w")).withColumn("place", F.col("off") - F.col("k"))
    often = each.groupBy("anchor", "place", "w").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("anchor", "place", "w")
    counted = each.where("times = 1").join(often, ["anchor", "place", "w"]).select("doc_id", "th", (F.col("lo") + F.col("k")).alias("start"), (F.col("lo") + F.col("k") + length).alias("stop"))
    spans = saved(whole.unionByName(some).unionByName(counted).groupBy("doc_id", "th").agg(F.sort_array(F.collect_set(F.struct("start", "stop"))).alias("spans")), "spans")
    scratch.release()
    return spans


def _removed(as_text: bool, least_words: int = 0):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, gone, parts, digests, texts = [], [], [], [], []
            for text, spans in zip(batch.column(1), batch.column(2), strict=True):
                raw = text.as_buffer().to_pybytes()
                merged: list[list[int]] = []
                for s in spans.as_py() or ():
                    if merged and s["start"] <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], s["stop"])
                    else:
                        merged.append([s["start"], s["stop"]])
                if least_words:
                    merged = [[a, b] for a, b in merged if len(raw[a:b].split()) >= least_words]
                at, kept = 0, []
                for a, b in merged:
                    kept.append(raw[at:a])
                    at = b
                kept.append(raw[at:])
                rest = b"".join(kept)
                sizes.append(len(raw))
                gone.append(len(raw) - len(rest))
                parts.append(len(merged))
                digests.append(hashlib.sha256(rest).hexdigest())
                texts.append("".join(x.decode("utf-8", "ignore") for x in kept) if as_text else None)
            arrays = [batch.column(0), pa.array(sizes, pa.int64()), pa.array(gone, pa.int64()), pa.array(parts, pa.int64()), pa.array(digests, pa.string())]
            names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            if as_text:
                arrays, names = [*arrays, pa.array(texts, pa.string()), *[batch.column(i) for i in range(3, batch.num_columns)]], [*names, "kept_text", *batch.schema.names[3:]]
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    return run


def without_repeats(docs: DataFrame, as_text: bool = False, least_words: int = 0, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256; with ``as_text`` also kept_text (characters cut in two are dropped) and all other columns.

    With ``least_words`` a run of repeated bytes goes only where it holds so many words, those that it cuts included.
    """
    text = F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    keyed = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("th"), text.alias("text"))
    spans = repeated_spans(keyed, **options).select(F.col("doc_id").alias("_d"), F.col("th").alias("_t"), "spans")
    rest = [c for c in docs.columns if c not in ("doc_id", "text")] if as_text else []
    left = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("_th"), text.alias("text"), *rest)
    both = left.join(spans, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_th") == F.col("_t")), "left").select("doc_id", "text", "spans", *rest)
    kinds = dict(docs.dtypes)
    schema = f"doc_id {kinds['doc_id']}, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept_text string" * as_text + "".join(f", `{c}` {kinds[c]}" for c in rest)
    return both.mapInArrow(trimmed(_removed(as_text, least_words)), schema)
