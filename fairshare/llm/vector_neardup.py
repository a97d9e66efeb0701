"""Near-duplicate vectors by hierarchical navigable small-world graphs, one per shard.

Vectors of one label are dealt into shards by a hash of their ids; a graph is built per shard, and every vector searches every shard
of its label. Widths are not guessed: each graph is audited against brute force on a spread of its vectors, which the audit's searches may not
step on, as if they came from another shard (shards are dealt by hash, so those are alike). The beam is doubled until the recall of links, of
all and by vector, or where the audited have none of nearest neighbours, passes. Where no beam up to ``MOST_BEAM`` passes, the shard is scanned exactly instead. A
search whose whole beam lies above the threshold may have missed some; it too is settled by an exact scan of that shard. What is found is verified by cosine in double precision. Equal vectors stand as one, with their number; of a search
that was scanned only the number of links and a spanning forest leave the task, so that a group of thousands gives no pairs.

Defined cases: null, empty and zero vectors, and those with null or non-finite components, link with nothing, as do null labels; vectors of
different dimensions are never compared; rows with equal vec_id are one vector, the first by label and components; a null vec_id
gives a row of its own that links with nothing; an empty table gives no rows; further columns are left aside.
"""

from __future__ import annotations

import io

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.llm.common import components, saved

#: Vectors of a shard and of a query block; neighbours per node (twice that on the ground layer); beams.
SHARD = 16_384
BLOCK = 4_096
NEIGHBOURS = 12
BUILD_BEAM = 32
FIRST_BEAM = 32
BATCH = 512
#: The audit: vectors of the shard that are looked at, and the share of their links that must be found.
AUDITED = 256
RECALL = 0.995
#: Wider beams cost more than an exact scan of the shard.
MOST_BEAM = 1_024


def _top(sims: np.ndarray, k: int) -> np.ndarray:
    """Places of the k largest of each row, largest first."""
    k = min(k, sims.shape[1])
    part = np.argpartition(-sims, k - 1, axis=1)[:, :k] if k < sims.shape[1] else np.broadcast_to(np.arange(k), (len(sims), k)).copy()
    order = np.argsort(-np.take_along_axis(sims, part, 1), axis=1, kind="stable")
    return np.take_along_axis(part, order, 1)


class SmallWorld:
    """Layers over nodes in order of falling level: layer l links the first ``sizes[l]`` of them."""

    def __init__(self, vectors: np.ndarray, layers: list[np.ndarray] | None = None) -> None:
        self.x = vectors
        self.layers = layers if layers is not None else []

    @staticmethod
    def levels(keys: np.ndarray, neighbours: int = NEIGHBOURS) -> np.ndarray:
        mixed = (keys.astype(np.uint64) ^ np.uint64(0x5851F42D4C957F2D)) * np.uint64(0x9E3779B97F4A7C15)
        u = ((mixed ^ (mixed >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / 2.0**53
        return np.floor(-np.log(np.maximum(u, 1e-12)) / np.log(neighbours)).astype(np.int64)

    @classmethod
    def build(cls, vectors: np.ndarray, levels: np.ndarray) -> SmallWorld:
        """``vectors`` in order of falling level."""
        graph = cls(vectors)
        sizes = [int((levels >= k).sum()) for k in range(int(levels[0]) + 1)]
        graph.layers = [np.zeros((0, 0), np.int32)] * len(sizes)
        for k in range(len(sizes) - 1, -1, -1):
            graph._grow(k, sizes[k], sizes[k + 1] if k + 1 < len(sizes) else 0)
        return graph

    def _grow(self, layer: int, size: int, above: int) -> None:
        degree = NEIGHBOURS * (2 if layer == 0 else 1)
        links = np.full((size, degree), -1, np.int32)
        self.layers[layer] = links
        have = 0
        while have < size:
            n = min(size - have, max(64, min(BATCH, have)))
            new = np.arange(have, have + n)
            inner = self.x[new] @ self.x[new].T
            np.fill_diagonal(inner, -2)
            near = _top(inner, min(n, degree))
            cand, sims = new[near], np.take_along_axis(inner, near, 1)
            if have:
                entry = self._descend(self.x[new], layer, above, have)
                found, got = self._beam(self.x[new], entry, layer, BUILD_BEAM, have)
                cand, sims = np.concatenate([cand, found], 1), np.concatenate([sims, got], 1)
            sims[sims <= -2] = -3
            best = _top(sims, BUILD_BEAM)
            links[new] = self._diverse(np.take_along_axis(cand, best, 1), np.take_along_axis(sims, best, 1), degree)
            self._back(links, new)
            have += n

    def _diverse(self, cand: np.ndarray, sims: np.ndarray, degree: int) -> np.ndarray:
        """Of candidates by falling similarity, those nearer to the node than to any taken before; the rest fills up."""
        v = self.x[np.maximum(cand, 0)]
        among = v @ v.transpose(0, 2, 1)
        n, c = cand.shape
        taken = np.zeros((n, c), bool)
        for k in range(c):
            nearest = np.where(taken[:, :k], among[:, k, :k], -2).max(1) if k else np.full(n, -2.0)
            taken[:, k] = (sims[:, k] > nearest) & (sims[:, k] > -2) & (taken[:, :k].sum(1) < degree)
        score = np.where(sims > -2, sims + 4.0 * taken, -9)
        best = _top(score, degree)
        out = np.where(np.take_along_axis(score, best, 1) > -9, np.take_along_axis(cand, best, 1), -1).astype(np.int32)
        if out.shape[1] < degree:
            out = np.concatenate([out, np.full((n, degree - out.shape[1]), -1, np.int32)], 1)
        return out

    def _back(self, links: np.ndarray, new: np.ndarray) -> None:
        """Links back from the new nodes' neighbours; who has too many keeps a diverse choice."""
        to, by = links[new].ravel(), np.repeat(new, links.shape[1])
        by, to = by[to >= 0], to[to >= 0]
        sims = np.einsum("ij,ij->i", self.x[by], self.x[to])
        order = np.lexsort((-sims, to))
        by, to, sims = by[order], to[order], sims[order]
        first = np.concatenate([[True], to[1:] != to[:-1]])
        nth = np.arange(len(to)) - np.maximum.accumulate(np.where(first, np.arange(len(to)), 0))
        degree = links.shape[1]
        keep = nth < degree
        by, to, sims, nth = by[keep], to[keep], sims[keep], nth[keep]
        nodes, row = np.unique(to, return_inverse=True)
        cand = np.full((len(nodes), degree), -1, np.int64)
        cand[row, nth] = by
        old = links[nodes]
        dup = (cand[:, :, None] == old[:, None, :]).any(2)
        cand[dup] = -1
        both = np.concatenate([old, cand], 1)
        for at in range(0, len(nodes), BATCH):
            part = both[at : at + BATCH]
            s = np.einsum("ij,ikj->ik", self.x[nodes[at : at + BATCH]], self.x[np.maximum(part, 0)])
            s[part < 0] = -3
            order = _top(s, part.shape[1])
            links[nodes[at : at + BATCH]] = self._diverse(np.take_along_axis(part, order, 1), np.take_along_axis(s, order, 1), degree)

    def _descend(self, q: np.ndarray, layer: int, above: int, have: int) -> np.ndarray:
        entry = np.zeros((len(q), 1), np.int64)
        for k in range(len(self.layers) - 1, layer, -1):
            entry = self._beam(q, entry, k, 4, len(self.layers[k]))[0]
            entry = np.where(entry < 0, 0, entry)
        return entry if above <= have else np.zeros((len(q), 1), np.int64)

    def _beam(self, q: np.ndarray, entry: np.ndarray, layer: int, width: int, have: int, hidden: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The ``width`` best nodes that a beam finds for each query, best first; -1 (similarity -3) where there are fewer.

        ``hidden``: a node for each query that its beam does not step on.
        """
        links = self.layers[layer]
        n = len(q)
        seen = np.zeros((n, have + 1), bool)
        rows = np.arange(n)
        ids = np.full((n, width), -1, np.int64)
        sims = np.full((n, width), -3.0, np.float32)
        open_ = np.zeros((n, width), bool)
        if hidden is not None:
            seen[rows, hidden] = True
            entry = np.where(entry == hidden[:, None], (hidden[:, None] + 1) % have, entry)
        e = np.sort(entry, 1)
        e[:, 1:][e[:, 1:] == e[:, :-1]] = -1
        e = e[:, : width]
        got = np.einsum("ij,ikj->ik", q, self.x[np.maximum(e, 0)])
        got[e < 0] = -3
        ids[:, : e.shape[1]], sims[:, : e.shape[1]], open_[:, : e.shape[1]] = e, got, e >= 0
        seen[rows[:, None], e] = True
        live = rows
        while len(live):
            best = np.where(open_[live], sims[live], -9).argmax(1)
            more = open_[live, best]
            live, best = live[more], best[more]
            if not len(live):
                break
            open_[live, best] = False
            near = links[ids[live, best]].astype(np.int64)
            near[near >= have] = -1
            known = seen[live[:, None], near]
            near[known] = -1
            seen[live[:, None], near] = True
            seen[:, -1] = False
            got = np.einsum("ij,ikj->ik", q[live], self.x[np.maximum(near, 0)])
            got[near < 0] = -3
            useful = (got > sims[live].min(1, keepdims=True)).any(1)
            some = live[useful]
            if len(some):
                all_ids = np.concatenate([ids[some], near[useful]], 1)
                all_sims = np.concatenate([sims[some], got[useful].astype(np.float32)], 1)
                all_open = np.concatenate([open_[some], near[useful] >= 0], 1)
                keep = np.argpartition(-all_sims, width - 1, axis=1)[:, :width]
                ids[some], sims[some], open_[some] = (np.take_along_axis(v, keep, 1) for v in (all_ids, all_sims, all_open))
        order = np.argsort(-sims, axis=1, kind="stable")
        return np.take_along_axis(ids, order, 1), np.take_along_axis(sims, order, 1)

    def search(self, q: np.ndarray, width: int, hidden: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        out = [self._beam(q[a : a + BATCH], self._descend(q[a : a + BATCH], 0, 0, 0), 0, min(width, len(self.x)), len(self.x), None if hidden is None else hidden[a : a + BATCH]) for a in range(0, len(q), BATCH)]
        return np.concatenate([i for i, _ in out]), np.concatenate([s for _, s in out])


def _unit(raw: np.ndarray) -> np.ndarray:
    wide = raw.astype(np.float64)
    return wide / np.linalg.norm(wide, axis=1, keepdims=True)


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = np.concatenate([c.flatten().to_numpy(zero_copy_only=False) for c in column.chunks])
    return flat.reshape(len(column), -1)


def audited_beam(graph: SmallWorld, unit: np.ndarray, threshold: float) -> tuple[int, float]:
    """The first beam, of doubling ones, whose recall passes, and that recall; 0 where none does: the shard is to be scanned."""
    probe = np.unique(np.linspace(0, len(unit) - 1, AUDITED).astype(np.int64))
    rows = np.arange(len(probe))
    sims = unit[probe] @ unit.T
    sims[rows, probe] = -2
    true = sims >= threshold
    if not true.any() and len(unit) > 1:
        true[rows, sims.argmax(1)] = True
    asked, width = true.any(1), FIRST_BEAM
    while width < len(unit):
        ids, near = graph.search(graph.x[probe], width, probe)
        got = np.zeros_like(true)
        r, c = np.nonzero(ids >= 0)
        got[r, ids[r, c]] = True
        got[near[:, -1] >= threshold] = True  # these are scanned in any case
        # of links, and of each vector's own links: those of a large group must not hide the others
        hits = true & got
        recall = min(float(hits.sum() / true.sum()), float((hits.sum(1)[asked] / true.sum(1)[asked]).mean()))
        if recall >= RECALL:
            return width, recall
        if width >= MOST_BEAM:
            break
        width *= 2
    return 0, 1.0


def _build(threshold: float):
    def run(table: pa.Table) -> pa.Table:
        ids, times = table.column("vec_id").to_numpy(), table.column("times").to_numpy()
        unit = _unit(_matrix(table.column("embedding")))
        levels = SmallWorld.levels(ids)
        order = np.lexsort((ids, -levels))
        unit, ids, times = unit[order], ids[order], times[order]
        graph = SmallWorld.build(unit.astype(np.float32), levels[order])
        width, recall = audited_beam(graph, unit, threshold)
        blob = io.BytesIO()
        np.savez(blob, ids=ids, times=times, unit=unit.astype(np.float64), width=width, n_layers=len(graph.layers), **{f"layer{k}": v for k, v in enumerate(graph.layers)})
        head = [pa.array([table.column(c)[0].as_py()], t) for c, t in (("label", pa.int64()), ("dim", pa.int32()), ("shard", pa.int32()))]
        return pa.table([*head, pa.array([len(ids)], pa.int64()), pa.array([width], pa.int32()), pa.array([recall]), pa.array([blob.getvalue()], pa.binary())], names=["label", "dim", "shard", "size", "beam", "recall", "graph"])

    return run


def _query(threshold: float):
    def run(asked: pa.Table, graphs: pa.Table) -> pa.Table:
        """One block of queries against one shard: pairs (b not null), or of scanned queries the links' number and forest edges."""
        out: dict[str, list] = {c: [] for c in ("a", "shard_a", "times_a", "b", "shard_b", "times_b", "scanned")}

        def put(a, shard_a, times_a, b, shard_b, times_b, scanned) -> None:
            for c, v in zip(out, (a, shard_a, times_a, b, shard_b, times_b, scanned), strict=True):
                out[c].append(v)

        if asked.num_rows and graphs.num_rows:
            held = np.load(io.BytesIO(graphs.column("graph")[0].as_py()))
            unit, ids, times = held["unit"], held["ids"], held["times"]
            graph = SmallWorld(unit.astype(np.float32), [held[f"layer{k}"] for k in range(int(held["n_layers"]))])
            shard = graphs.column("shard")[0].as_py()
            q = _unit(_matrix(asked.column("embedding")))
            q_ids, q_times, q_shard = (asked.column(c).to_numpy() for c in ("vec_id", "times", "own"))
            full = np.ones(len(q), bool)
            if int(held["width"]):
                found, sims = graph.search(q.astype(np.float32), int(held["width"]))
                full = sims[:, -1] >= threshold - 1e-4
                part = np.flatnonzero(~full)
                r, c = np.nonzero((sims[part] >= threshold - 1e-4) & (found[part] >= 0))
                r, other = part[r], found[part][r, c]
                exact = np.einsum("ij,ij->i", q[r], unit[other])
                ok = (exact >= threshold) & (q_ids[r] != ids[other])
                for i, j in zip(r[ok], other[ok], strict=True):
                    put(q_ids[i], q_shard[i], q_times[i], ids[j], shard, times[j], None)
            roots: dict[int, int] = {}

            def root(v: int) -> int:
                while roots.setdefault(v, v) != v:
                    roots[v] = v = roots[roots[v]]
                return v

            scan = np.flatnonzero(full)
            for at in range(0, len(scan), 256):
                block = scan[at : at + 256]
                hits = q[block] @ unit.T >= threshold
                hits &= q_ids[block][:, None] != ids[None, :]
                for i, row in zip(block, hits, strict=True):
                    near = np.flatnonzero(row)
                    put(q_ids[i], q_shard[i], q_times[i], None, shard, None, int(times[near].sum()))
                    for j in near:
                        x, y = root(int(q_ids[i])), root(int(ids[j]))
                        if x != y:
                            roots[y] = x
                            put(q_ids[i], q_shard[i], q_times[i], ids[j], shard, times[j], -1)
        kinds = {"a": pa.int64(), "shard_a": pa.int32(), "times_a": pa.int64(), "b": pa.int64(), "shard_b": pa.int32(), "times_b": pa.int64(), "scanned": pa.int64()}
        return pa.table({c: pa.array([None if v is None else int(v) for v in out[c]], t) for c, t in kinds.items()})

    return run


def usable(embedding, label):
    """Whether a vector may link: its label known, its components all known and finite, not all zero."""
    bad = F.exists(embedding, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    some = F.exists(embedding, lambda x: x != 0)
    return F.coalesce(label.isNotNull() & ~bad & some, F.lit(False))


def near_duplicates(vectors: DataFrame, threshold: float = 0.93, shard: int = SHARD, block: int = BLOCK) -> DataFrame:
    """vec_id, n_links, component_id, kept per vector."""
    columns = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"), F.col("label").cast("long").alias("label"))
    one = columns.where("vec_id is not null").groupBy("vec_id").agg(F.min(F.struct("label", "embedding")).alias("x")).select("vec_id", "x.*")
    one = saved(one.withColumn("ok", usable(F.col("embedding"), F.col("label"))), "vectors")
    # cosines of vectors of huge or tiny components are those of the same direction at size 1
    scaled = F.transform("embedding", lambda x: x / F.array_max(F.transform("embedding", lambda y: F.abs(y))))
    alike = one.where("ok").groupBy("label", "embedding").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("times"))
    reps = alike.select(F.col("rep").alias("vec_id"), "label", scaled.alias("embedding"), "times", F.size("embedding").alias("dim"))
    sizes = reps.groupBy("label", "dim").agg(F.count(F.lit(1)).alias("n"))
    counts = sizes.select("label", "dim", F.ceil(F.col("n") / shard).cast("int").alias("shards"), F.ceil(F.col("n") / block).cast("int").alias("blocks"))
    placed = reps.join(counts, ["label", "dim"])
    placed = saved(placed.withColumns({"shard": F.pmod(F.xxhash64("vec_id"), F.col("shards")).cast("int"), "block": F.pmod(F.xxhash64(F.lit(5), "vec_id"), F.col("blocks")).cast("int")}), "placed")
    graphs = saved(placed.select("label", "dim", "shard", "vec_id", "times", "embedding").groupBy("label", "dim", "shard").applyInArrow(lambda t: _build(threshold)(t), "label long, dim int, shard int, size long, beam int, recall double, graph binary"), "graphs")
    asked = placed.select("label", "dim", "block", "vec_id", "times", "embedding", F.col("shard").alias("own"), F.explode(F.sequence(F.lit(0), F.col("shards") - 1)).alias("shard"))
    spread = graphs.join(counts, ["label", "dim"]).select("label", "dim", "shard", "graph", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
    keys = ["label", "dim", "shard", "block"]
    found = saved(asked.groupBy(*keys).cogroup(spread.groupBy(*keys)).applyInArrow(lambda a, g: _query(threshold)(a, g), "a long, shard_a int, times_a long, b long, shard_b int, times_b long, scanned long"), "found")
    pairs = found.where("b is not null and scanned is null")
    both = pairs.select("a", "b", F.col("shard_b").alias("s"), F.col("times_b").alias("t")).unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), F.col("shard_a").alias("s"), F.col("times_a").alias("t"))).dropDuplicates(["a", "b"])
    seen = both.select("a", "s", "t", F.lit(0).cast("long").alias("scanned")).unionByName(found.where("b is null").select("a", F.col("shard_b").alias("s"), F.lit(0).cast("long").alias("t"), "scanned"))
    links = seen.groupBy("a", "s").agg(F.greatest(F.sum("t"), F.max("scanned")).alias("n")).groupBy("a").agg(F.sum("n").alias("n"))
    members = one.where("ok").join(alike, ["label", "embedding"]).select("vec_id", "rep", "times")
    edges = found.where("b is not null").select("a", "b")
    group = components(edges)
    linked = members.join(links, members.rep == links.a, "left").select("vec_id", "rep", (F.col("times") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"))
    linked = linked.join(group, linked.rep == group.id, "left").select(F.col("vec_id").alias("_v"), "n_links", F.coalesce("component", "rep").alias("component_id"))
    told = one.select("vec_id").join(linked, F.col("vec_id") == F.col("_v"), "left").select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    unknown = columns.where("vec_id is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return told.unionByName(unknown).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
