"""Packing token sequences: best fit by decreasing length, then swap-based local search between underfull bins.

Lengths lie between 1 and the capacity, so a histogram of lengths (at most ``capacity`` rows, whatever the corpus) says all that packing
needs. The driver solves it over classes of equal bins: a class is what its bins hold, and how many there are. The search moves
one document, exchanges one for one, or two for one, from an emptier to a fuller class wherever the sum of squared fills rises,
so that the emptier bins run empty. The pieces then find their places by their rank among pieces of the same length, which is counted
in chunks; no length, however frequent, meets in one task.

Defined cases: null text is the empty text (its sequence is the end token alone); repeated rows are packed each; an empty table
gives no rows; further columns are left aside. Texts are encoded whole, however long.
"""

from __future__ import annotations

import bisect
import json
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.llm.common import ranked, saved

CAPACITY = 1024
END_ID = 2
#: Fixed value: how byte_bpe_50k.json cuts a text before merging.
PRETOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def default_vocabulary() -> str:
    from fairshare import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


@lru_cache(maxsize=2)
def encoder(path: str):
    """Text to ids, as the tokenizers library gives them for this byte-level BPE file without adding special tokens.

    The file's own vocabulary drives the faster of two public implementations; they are held against each other on a probe
    text, and the tokenizers library itself is used where they differ.
    """
    import tiktoken
    from tokenizers import Tokenizer

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    letter = {chr(b): b for b in shown} | {chr(256 + n): b for n, b in enumerate(b for b in range(256) if b not in set(shown))}
    special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
    ranks = {bytes(letter[c] for c in t): i for t, i in spec["model"]["vocab"].items() if t not in special}
    fast = tiktoken.Encoding("bytes", pat_str=PRETOKEN, mergeable_ranks=ranks, special_tokens=special)
    slow = Tokenizer.from_file(path)
    marks = list(special)

    def encode(text: str) -> list[int]:
        if any(m in text for m in marks):
            return fast.encode(text, allowed_special="all")
        return fast.encode_ordinary(text)

    probe = "Ünd it's 12,000\n\n  für die  keit… \t<|endoftext|>   x é ça va?  "
    if encode(probe) != slow.encode(probe, add_special_tokens=False).ids:
        return lambda text: slow.encode(text, add_special_tokens=False).ids
    return encode


def pieces(length: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document: whole ones, but the first, which takes what is left over."""
    if length <= capacity:
        return [(0, length)]
    first = length % capacity or capacity
    return [(0, first), *((s, capacity) for s in range(first, length, capacity))]


def tokenised(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """The pieces of all documents: doc_id, piece, start, length, ids_crc32, and ``ids`` if asked for."""
    path = vocabulary or default_vocabulary()
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                rows: list[tuple] = []
                ids_out: list[np.ndarray] = []
                for doc, text in zip(part.column(0), part.column(1), strict=True):
                    ids = np.array([*encode(text.as_py() or ""), end_id], dtype="<u4")
                    for k, (s, n) in enumerate(pieces(len(ids), capacity)):
                        rows.append((doc.as_py(), k, s, n, zlib.crc32(ids[s : s + n].tobytes())))
                        if with_ids:
                            ids_out.append(ids[s : s + n].astype("i4"))
                columns = list(zip(*rows, strict=True)) or [[]] * 5
                arrays = [pa.array(columns[0], part.schema.field(0).type), pa.array(columns[1], pa.int32()), *[pa.array(c, pa.int64()) for c in columns[2:]]]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                if with_ids:
                    arrays.append(pa.array(ids_out, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(arrays, names=names)

    return docs.select("doc_id", "text").mapInArrow(cut, schema)


Bin = tuple[tuple[int, int], ...]  # (length, how many) by decreasing length


def _with(content: Bin, change: dict[int, int]) -> Bin:
    held = Counter(dict(content))
    for s, n in change.items():
        held[s] += n
    return tuple(sorted(((s, n) for s, n in held.items() if n), reverse=True))


def _fill(content: Bin) -> int:
    return sum(s * n for s, n in content)


def best_fit(counts: dict[int, int], capacity: int) -> Counter[Bin]:
    """Best fit, longest first, over classes of equal bins."""
    by_free: dict[int, Counter[Bin]] = {}

    def put(content: Bin, n: int) -> None:
        if n:
            by_free.setdefault(capacity - _fill(content), Counter())[content] += n

    for s in sorted(counts, reverse=True):
        left = counts[s]
        frees = sorted(f for f in by_free if f >= s)
        k = bisect.bisect_left(frees, s)
        while left and k < len(frees):
            f = frees[k]
            k += 1
            for content, n in sorted(by_free.pop(f).items()):
                each = f // s
                bins = min(n, left // each)
                put(_with(content, {s: each}), bins)
                left -= bins * each
                n -= bins
                if n and left and left < each:
                    put(_with(content, {s: left}), 1)
                    left, n = 0, n - 1
                put(content, n)
        each = capacity // s
        put(((s, each),), left // each)
        if left % each:
            put(((s, left % each),), 1)
    out: Counter[Bin] = Counter()
    for found in by_free.values():
        out.update(found)
    return out


def improved(bins: Counter[Bin], capacity: int, told: list[int] | None = None) -> Counter[Bin]:
    """Local search: while a move or an exchange between two underfull classes raises the sum of squared fills, it is made.

    It ends at the smallest number of bins that the total length allows, or when nothing helps; as each step raises that sum, it
    ends. A step treats all equal bins of its two classes at once. ``told`` gets the number of steps.
    """
    bins = Counter(bins)
    least = -(-sum(_fill(c) * n for c, n in bins.items()) // capacity)
    steps, barren = 0, set()
    while sum(bins.values()) > least and (step := _step(bins, capacity, barren)) is not None:
        steps += 1
        giver, taker, moved = step
        n = min(bins[giver], bins[taker]) if giver != taker else bins[giver] // 2
        for content, sign in ((giver, -1), (taker, 1)):
            bins[content] -= n
            rest = _with(content, {s: sign * k for s, k in moved.items()})
            if rest:
                bins[rest] += n
        bins = +bins
    if told is not None:
        told.append(steps)
    return bins


def _choices(giver: Bin) -> list[tuple[int, dict[int, int]]]:
    """What a bin can give: one document, or two, with their length."""
    sizes = [s for s, _ in giver]
    outs = [{s: 1} for s in sizes] + [dict(Counter((a, b))) for i, a in enumerate(sizes) for b in sizes[i:] if a != b or dict(giver)[a] > 1]
    return [(sum(s * n for s, n in o.items()), o) for o in outs]


def _step(bins: Counter[Bin], capacity: int, barren: set[tuple[Bin, Bin]]) -> tuple[Bin, Bin, dict[int, int]] | None:
    """Giver, taker, and what goes from the one to the other (negative: comes back). ``barren``: pairs known to have no step."""
    open_bins = sorted((_fill(c), c) for c in bins if _fill(c) < capacity)
    for fill, giver in open_bins:
        outs = None
        for full, taker in reversed(open_bins):
            if full < fill or taker == giver and bins[giver] < 2:
                break
            if (giver, taker) in barren:
                continue
            outs = outs or _choices(giver)
            free = capacity - full
            best = max((x for x, o in outs if x <= free and sum(o.values()) == 1), default=None)
            if best:
                return giver, taker, {best: 1}
            found = [(x - b, o, {b: 1}) for x, o in outs for b, _ in taker if 0 < x - b <= free and b not in o]
            pairs = [(a, b) for i, (a, n) in enumerate(taker) for b in [a] * (n > 1) + [c for c, _ in taker[i + 1 :]]]
            found += [(s - a - b, {s: 1}, dict(Counter((a, b)))) for s, _ in giver for a, b in pairs if 0 < s - a - b <= free and s not in (a, b)]
            if found:
                _, out, back = max(found, key=lambda t: (t[0], sorted(t[1].items()), sorted(t[2].items())))
                return giver, taker, out | {s: -n for s, n in back.items()}
            barren.add((giver, taker))
    return None


def placements(bins: Counter[Bin]) -> dict[str, np.ndarray]:
    """Where the pieces of each length go, by rank: sorted (length, first rank), with the first bin and the offset."""
    rows: list[tuple[int, int, int, int]] = []
    used: Counter[int] = Counter()
    first_bin = 0
    for content, n in sorted(bins.items(), reverse=True):
        offset = 0
        for s, k in content:
            for _ in range(k):
                rows.append((s, used[s], first_bin, offset))
                used[s] += n
                offset += s
        first_bin += n
    rows.sort()
    return {k: np.array([r[i] for r in rows], dtype=np.int64) for i, k in enumerate(("length", "rank", "bin", "offset"))}


def pack(found: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Adds sequence_id and offset to pieces that have a ``length``; their order among equal lengths is by doc_id and piece."""
    counts = {int(r["length"]): r["n"] for r in found.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most ``capacity`` rows
    if any(not 0 < s <= capacity for s in counts):
        raise ValueError(f"lengths must lie between 1 and {capacity}")
    where = placements(improved(best_fit(counts, capacity), capacity))
    spread = np.int64(1) << 48
    keys = where["length"] * spread + where["rank"]
    order = [F.col("doc_id"), F.col("piece"), F.col("ids_crc32")]
    numbered = ranked(found, ["length"], order, "_rank")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("length", "_rank"))
            at = np.searchsorted(keys, length * spread + rank, side="right") - 1
            arrays = [batch.column(i) for i, c in enumerate(batch.schema.names) if c != "_rank"]
            arrays += [pa.array(where["bin"][at] + rank - where["rank"][at]), pa.array(where["offset"][at])]
            yield pa.RecordBatch.from_arrays(arrays, names=[*(c for c in batch.schema.names if c != "_rank"), "sequence_id", "offset"])

    schema = ", ".join(f"`{c}` {t}" for c, t in found.dtypes) + ", sequence_id bigint, offset bigint"
    return numbered.mapInArrow(place, schema)


def packed_documents(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for all documents."""
    return pack(saved(tokenised(docs, vocabulary, capacity, end_id), "pieces"), capacity)


def packed_sequences(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """The sequences themselves: sequence_id, ids (at most ``capacity``), doc_ids in order."""
    placed = pack(saved(tokenised(docs, vocabulary, capacity, end_id, with_ids=True), "pieces"), capacity)
    rows = F.sort_array(F.collect_list(F.struct("offset", "doc_id", "ids")))  # at most ``capacity`` pieces each
    return placed.groupBy("sequence_id").agg(rows.alias("r")).select("sequence_id", F.flatten("r.ids").alias("ids"), F.col("r.doc_id").alias("doc_ids"))
