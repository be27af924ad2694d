"""Exact Jaccard join of documents over word shingles, by pivots in the metric space.

1 - Jaccard is a metric. Documents that share no rare shingle lie at distance
near 1 and can never meet, so the corpus is first cut into regions that are
closed under links; inside a region pivots make Voronoi cells, the triangle
inequality says which documents near a border must visit another cell, and
cells are joined recursively. A cell whose documents are already connected
needs no comparison; a pair is compared only if its distances to every pivot
differ by at most the threshold.

How regions come about, without a lossy step:
 1. Documents with equal shingle sets are one class (id: hash of the set).
 2. Shingles of classes, packed and dealt out by shingle, are counted by runs of classes (a class
    that k tasks saw counts k times). Shingles that count once can be in no intersection and stop here.
 3. Sent home to their run, a class knows its shared shingles and, by size,
    how many it has of its own. Ordered by rarity, the smaller of two linked
    classes has a common shingle among its first n - ceil(6n/7) + 1 shingles and
    the larger among its first n - ceil(3n/4) + 1. Classes whose own shingles fill that prefix
    are linked with nothing and leave.
 4. Among the rest, a class is tied to the nearest smaller class with the
    same prefix shingle; the components of these ties are the regions.

A region too large for a task (`region_bytes`) is joined by all tasks: a few
pivots travel to its rows, rows near a pivot are attached, the others give the
next pivots; the rows left at the end are compared with all rows of the region
in blocks, through the pivots' windows.

Null, empty and word-free texts have an empty set and are linked with nothing;
a text of fewer words than a shingle has its whole sequence as one. Repeated
rows and equal ids are rows with the same class. No rows give no rows.
Shingles are compared by all bits of 64-bit hashes, classes by a 64-bit hash of the
set; words are not compared again. Among n values the chance that any two
collide is below n^2 / 2^65: 1 in 3,000 for 10^8 classes. A false match of two
shingles alone changes one overlap by one.
"""

from __future__ import annotations

import itertools
import math
import struct

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.llm.common import discard, fixed_order, gram_hashes, hashed, private, public, slices, space_words, staged, table, utf8, with_value

WORDS, PERCENT = 5, 75


def shingle_sets(texts: list[bytes], k: int = WORDS):
    """Sorted distinct shingle hashes of each text."""
    words = [space_words(t) for t in texts]
    every, at, out = hashed([w for x in words for w in x]), 0, []
    for x in words:
        h = every[at : at + len(x)]
        at += len(x)
        out.append(np.unique(gram_hashes(h, min(k, len(h)))) if len(h) else h)
    return out


def set_key(s) -> int:
    """A class id: a hash of the whole set."""
    with np.errstate(over="ignore"):
        mixed = (s ^ (s >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        v = int(np.add.reduce(mixed, dtype=np.uint64)) ^ (int(np.bitwise_xor.reduce(s)) * 0x94D049BB133111EB & 0xFFFFFFFFFFFFFFFF)
    v = (v + len(s) * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF
    return v - (1 << 64) if v >> 63 else v


def _classes(k: int):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for b in slices(batch, "text"):
                sets = shingle_sets(utf8(b, "text"), k)
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("tag"), pa.array([len(s) for s in sets], pa.int64()), pa.array([set_key(s) if len(s) else None for s in sets], pa.int64())], names=["doc_id", "tag", "n_shingles", "key"])

    return run


def _width(parts: int) -> int:
    """Bytes of a 64-bit hash's quotient by the number of parts."""
    return 8 - (parts.bit_length() - 1) // 8


def _packed(owner, s, parts: int, df=None) -> bytes:
    """Columns of one blob: steps of ascending owners (1 byte if all fit, else 2), the quotients of shingles, and what else is known of them (1 byte)."""
    q = (s // np.uint64(parts)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, : _width(parts)]
    step = np.diff(owner, prepend=0)
    wide = 2 if step.max(initial=0) > 255 else 1
    return b"".join([struct.pack("<qq", len(s), wide), step.astype(f"<u{wide}").tobytes(), q.tobytes(), b"" if df is None else df.tobytes()])


def _unpacked(blob, part: int, parts: int):
    """Owners, shingles (all 64 bits again) and the bytes that are left."""
    (n, wide), w = struct.unpack_from("<qq", blob), _width(parts)
    owner = np.cumsum(np.frombuffer(blob, f"<u{wide}", n, 16), dtype=np.int64)
    q = np.zeros((n, 8), np.uint8)
    q[:, :w] = np.frombuffer(blob, np.uint8, n * w, 16 + wide * n).reshape(n, w)
    s = q.view("<u8").ravel() * np.uint64(parts) + np.uint64(part)
    return owner, s, np.frombuffer(blob, np.uint8, offset=16 + (wide + w) * n)


def _spread(k: int, parts: int, flush: int = 1_000_000):
    """Deals the shingles of every class that a task sees out to parts by shingle.

    Classes leave in runs of about `flush` shingles and at most 2^16 classes. A run has
    one list of its classes, and its shingles name their class by the place in that list, so a
    shingle costs the same bytes among few parts and among many.
    """
    flush = max(flush, min(4 * flush, 128 * parts))

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        context = TaskContext.get()
        task = context.partitionId() if context else 0
        seen: set[int] = set()
        held, held_n, serial = [], 0, 0

        def out():
            keys = np.array([x for x, _ in held], np.int64)
            sizes = np.array([len(s) for _, s in held], np.int64)
            s, owner = np.concatenate([s for _, s in held]), np.repeat(np.arange(len(held)), sizes)
            name = set_key(np.concatenate([gram_hashes(keys.view(np.uint64), 1), np.array([task, serial], np.uint64)]))
            part = (s % np.uint64(parts)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            cuts = np.searchsorted(part[order], np.arange(parts + 1))
            rows = [(-1 - name % parts, name, keys.astype("<i8").tobytes() + sizes.astype("<i8").tobytes())]
            for p in np.flatnonzero(np.diff(cuts)).tolist():
                at = order[cuts[p] : cuts[p + 1]]
                rows.append((p, name, _packed(owner[at], s[at], parts)))
            return pa.RecordBatch.from_arrays([pa.array(x, kind) for x, kind in zip(zip(*rows), (pa.int32(), pa.int64(), pa.binary()))], names=["part", "run", "blob"])

        for batch in batches:
            for b in slices(batch, "text"):
                for s in shingle_sets(utf8(b, "text"), k):
                    if len(s) and (key := set_key(s)) not in seen:
                        seen.add(key)
                        held.append((key, s))
                        held_n += len(s)
                        if held_n >= flush or len(held) >> 16:
                            yield out()
                            held, held_n, serial = [], 0, serial + 1
        if held:
            yield out()

    return run


RETURNED = "home int, part int, run long, blob binary"


def _count_shared(parts: int):
    """Counts the runs' classes of each shingle of a part; shared shingles go home to their run, as its list of classes does."""

    def run(t):
        import pyarrow as pa

        part, names, blobs = t.column("part")[0].as_py(), t.column("run").to_pylist(), t.column("blob").to_pylist()
        if part < 0:
            rows = [(x % parts, part, x, blob) for x, blob in zip(names, blobs)]
        else:
            got = [_unpacked(x, part, parts)[:2] for x in blobs]
            s = np.concatenate([x for _, x in got])
            order = np.argsort(s, kind="stable")
            first = np.flatnonzero(np.concatenate([[True], s[order][1:] != s[order][:-1]]))
            n = np.diff(np.append(first, len(s)))
            df = np.empty(len(s), np.uint8)  # rarity: eight steps for every doubling
            df[order] = np.repeat(np.minimum(255, 8 * np.log2(n)).astype(np.uint8), n)
            rows, at = [], 0
            for name, (owner, own) in zip(names, got):
                d = df[at : at + len(own)]
                at += len(own)
                keep = np.flatnonzero(d)
                if len(keep):
                    rows.append((name % parts, part, name, _packed(owner[keep], own[keep], parts, d[keep])))
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.binary()]
        return pa.table([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], names=["home", "part", "run", "blob"])

    return run


def prefix_lengths(n, percent: int = PERCENT):
    """(smaller side's, larger side's) prefix in shingles by rarity."""
    larger = n - (percent * n + 99) // 100 + 1
    smaller = n - (2 * percent * n + 99 + percent) // (100 + percent) + 1
    return smaller, larger


def _survivors(parts: int, percent: int):
    """Classes whose own shingles don't fill their prefix, with shared shingles by rarity."""

    def run(t):
        import pyarrow as pa

        rows = sorted(zip(t.column("run").to_pylist(), t.column("part").to_pylist(), t.column("blob").to_pylist()))
        keys_out, n_out, shared_out = [], [], []
        for _, own in itertools.groupby(rows, lambda r: r[0]):
            (_, mark, listed), *blobs = own  # the list's part is below 0
            if mark >= 0:
                raise RuntimeError("a run of classes came without its list: its task was repeated on other rows")
            if not blobs:
                continue
            keys, n = np.frombuffer(listed, "<i8").reshape(2, -1)
            owner, s, df = (np.concatenate(c) for c in zip(*(_unpacked(blob, part, parts) for _, part, blob in blobs)))
            order = np.lexsort((s, df, owner))
            owner, s = owner[order], s[order]
            start = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
            shared = np.diff(np.append(start, len(owner)))
            n, keys = n[owner[start]], keys[owner[start]]
            for i in np.flatnonzero(n - shared < prefix_lengths(n, percent)[1]):
                keys_out.append(keys[i])
                n_out.append(n[i])
                shared_out.append(s[start[i] : start[i] + shared[i]].tobytes())
        return pa.table([pa.array(keys_out, pa.int64()), pa.array(n_out, pa.int64()), pa.array(shared_out, pa.binary())], names=["key", "n", "shared"])

    return run


def _prefixes(parts: int, percent: int):
    """Deals prefix shingles out to parts: shingle, class, size, and whether it is in the smaller side's prefix."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            keys, ns = b.column("key").to_numpy(), b.column("n").to_numpy()
            smaller, larger = prefix_lengths(ns, percent)
            got = []
            for key, n, data, i, j in zip(keys, ns, b.column("shared").to_pylist(), smaller, larger):
                s = np.frombuffer(data, np.uint64)
                own = n - len(s)
                s = s[: max(0, j - own)]
                got.append((s, np.full(len(s), key), np.full(len(s), n), np.arange(len(s)) < i - own))
            if not got:
                continue
            s, key, n, small = (np.concatenate(c) for c in zip(*got))
            part = ((s ^ (s >> np.uint64(48))) % np.uint64(parts)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            cuts = np.searchsorted(part[order], np.arange(parts + 1))
            rows = [(p, *(c[order[cuts[p] : cuts[p + 1]]].astype(kind).tobytes() for c, kind in ((s, "<u8"), (key, "<i8"), (n, "<i4"), (small, "<u1")))) for p in range(parts) if cuts[p + 1] > cuts[p]]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, kind) for x, kind in zip(zip(*rows), [pa.int32(), *[pa.binary()] * 4])], names=["part", "s", "k", "n", "small"])

    return run


def _ties(percent: int):
    """Ties a class to the nearest smaller one with the same prefix shingle, if their sizes allow a link."""

    def run(t):
        import pyarrow as pa

        s, key, n, small = (np.frombuffer(b"".join(t.column(c).to_pylist()), kind) for c, kind in (("s", "<u8"), ("k", "<i8"), ("n", "<i4"), ("small", "<u1")))
        order = np.lexsort((key, n, s))
        s, key, n, small = s[order], key[order], n[order].astype(np.int64), small[order].astype(bool)
        at = np.arange(len(s))
        last = np.maximum.accumulate(np.where(small, at, -1))
        before = np.concatenate([[-1], last[:-1]])
        ok = before >= 0
        ok[ok] = (s[before[ok]] == s[ok]) & (100 * n[before[ok]] >= percent * n[ok]) & (key[before[ok]] != key[ok])
        pairs = np.unique(np.column_stack([key[ok], key[before[ok]]]), axis=0) if ok.any() else np.zeros((0, 2), np.int64)
        return pa.table([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["a", "b"])

    return run


def components(edges: DataFrame) -> DataFrame:
    """node, root (smallest node of its component) by alternating star contractions. Expects a, b.

    A node's neighbours are summed to their minimum before the shuffle and joined
    back by an equi-join that can be split, so a hub is no single task's work.
    """
    e = staged(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "edges")

    def mark(df):
        return df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()

    held, was = e, mark(e)
    while was[0]:
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m")).select("v", F.least("v", "m").alias("m"))
        e = both.join(least, F.col("a") == F.col("v")).where("b > a and b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = e.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m"))
        e = e.join(least, F.col("a") == F.col("v")).select(F.explode(F.array(F.struct("a", "m"), F.struct(F.col("b").alias("a"), "m"))).alias("x")).select(F.col("x.a").alias("a"), F.col("x.m").alias("b")).where("a <> b").distinct()
        e = staged(e, "edges")
        discard(held)
        held, now = e, mark(e)
        if now == was:
            break
        was = now
    return e.select(F.col("a").alias("node"), F.col("b").alias("root")).union(e.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


class Region:
    """Exact join of the classes of one region: connects those within the threshold."""

    def __init__(self, sets: list, sizes, percent: int = PERCENT, base: int = 16):
        self.n, self.percent, self.base = np.asarray(sizes, np.int64), percent, base
        self.eps = 1 - percent / 100 + 1e-9
        self.counts = np.array([len(s) for s in sets])
        flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
        _, self.flat = np.unique(flat, return_inverse=True)
        self.start = np.concatenate([[0], np.cumsum(self.counts)[:-1]]).astype(np.int64)
        self.vocabulary = int(self.flat.max(initial=-1)) + 1
        self.parent = np.arange(len(sets))
        self.compared = 0

    def root(self, i: int) -> int:
        while self.parent[i] != i:
            self.parent[i] = self.parent[self.parent[i]]
            i = self.parent[i]
        return int(i)

    def roots(self, idx):
        return np.array([self.root(i) for i in idx])

    def union(self, i: int, j: int) -> None:
        a, b = self.root(i), self.root(j)
        self.parent[max(a, b)] = min(a, b)

    def overlap(self, i: int, idx):
        """Sizes of the intersections of class i with classes idx."""
        self.compared += len(idx)
        if len(idx) == 0:
            return np.zeros(0, np.int64)
        mark = np.zeros(self.vocabulary + 1, np.int64)
        mark[self.flat[self.start[i] : self.start[i] + self.counts[i]]] = 1
        counts = self.counts[idx]
        rows = np.repeat(self.start[idx] - np.concatenate([[0], np.cumsum(counts)[:-1]]), counts) + np.arange(counts.sum())
        return np.bincount(np.repeat(np.arange(len(idx)), counts), mark[self.flat[rows]], len(idx)).astype(np.int64)

    def linked(self, i: int, idx, o):
        return 100 * o >= self.percent * (self.n[i] + self.n[idx] - o)

    def distance(self, i: int, idx, o):
        return 1 - o / np.maximum(1, self.n[i] + self.n[idx] - o)

    def solve(self, idx=None) -> None:
        todo = [np.arange(len(self.n)) if idx is None else idx]
        while todo:
            idx = todo.pop()
            if len(idx) < 2 or len(set(self.roots(idx))) == 1:
                continue
            if len(idx) <= self.base:
                self.brute(idx, np.zeros((0, len(idx))))
                continue
            pivots = self.pivots(idx)
            roots = self.roots(idx)
            if (roots == roots[0]).all():
                continue
            near = pivots.argmin(axis=0)
            own = pivots[near, np.arange(len(idx))]
            for j in range(len(pivots)):
                cell = near == j
                if not cell.any():
                    continue
                guest = ~cell & (pivots[j] <= own + 2 * self.eps) & (pivots[j] <= pivots[j][cell].max() + self.eps)
                part = cell | guest
                if len(set(roots[part])) == 1:
                    continue
                if part.sum() <= 0.75 * len(idx):
                    todo.append(idx[part])
                else:
                    self.brute(idx[part], pivots[:, part])

    def pivots(self, idx, most: int = 8):
        """Distances of idx to pivots, each the farthest from those before; near classes are connected to them."""
        out, at = [], int(np.argmax(self.n[idx]))
        while True:
            o = self.overlap(idx[at], idx)
            for i in idx[self.linked(idx[at], idx, o)]:
                self.union(int(idx[at]), int(i))
            out.append(self.distance(idx[at], idx, o))
            nearest = np.min(out, axis=0)
            at = int(nearest.argmax())
            if len(out) == most or nearest[at] <= self.eps:
                return np.array(out)

    def brute(self, idx, pivots) -> None:
        """Compares what is not connected yet and the pivots' windows allow."""
        roots = self.roots(idx)
        values, n = np.unique(roots, return_counts=True)
        rest = np.flatnonzero(roots != values[n.argmax()])
        for x in rest:
            i = int(idx[x])
            fits = (100 * self.n[idx] >= self.percent * self.n[i]) & (100 * self.n[i] >= self.percent * self.n[idx])
            if len(pivots):
                fits &= (np.abs(pivots - pivots[:, x : x + 1]) <= self.eps).all(axis=0)
            others = idx[fits]
            others = others[self.roots(others) != self.root(i)] if len(others) else others
            for j in others[self.linked(i, others, self.overlap(i, others))]:
                self.union(i, int(j))


def _join_regions(percent: int):
    def run(t):
        import pyarrow as pa

        region, key, n = (t.column(c).to_numpy() for c in ("region", "key", "n"))
        data = t.column("shared").to_pylist()
        order = np.lexsort((key, region))
        cuts = np.append(np.flatnonzero(np.concatenate([[True], np.diff(region[order]) != 0])), len(order))
        keys, roots = [], []
        for a, b in zip(cuts, cuts[1:]):
            rows = order[a:b]
            r = Region([np.frombuffer(data[i], np.uint64) for i in rows], n[rows], percent)
            r.solve()
            keys.append(key[rows])
            roots.append(key[rows][r.roots(range(len(rows)))])
        return pa.table([pa.array(np.concatenate(keys)), pa.array(np.concatenate(roots))], names=["key", "root"])

    return run


def _to_pivots(pivots: list, percent: int):
    """Adds each row's distances to pivots to `far` and the pivots that it is linked with to `near`."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            data = [np.frombuffer(x, np.uint64) for x in b.column("shared").to_pylist()]
            sizes = b.column("n").to_numpy()
            far, near = b.column("far").to_pylist(), b.column("near").to_pylist()
            for p_key, p_n, p_set in pivots:
                r = Region([p_set, *data], [p_n, *sizes], percent)
                idx = np.arange(1, len(data) + 1)
                o = r.overlap(0, idx)
                d, ok = r.distance(0, idx, o), r.linked(0, idx, o)
                for i in range(len(data)):
                    far[i].append(float(d[i]))
                    if ok[i]:
                        near[i].append(p_key)
            yield pa.RecordBatch.from_arrays([b.column("key"), b.column("n"), b.column("shared"), pa.array(far, pa.list_(pa.float64())), pa.array(near, pa.list_(pa.int64()))], names=["key", "n", "shared", "far", "near"])

    return run


def _to_block(block: list, percent: int):
    """Links between a block of rows and all rows whose distances to the pivots differ little enough."""

    def run(batches):
        import pyarrow as pa

        eps = 1 - percent / 100 + 1e-9
        for b in batches:
            data = [np.frombuffer(x, np.uint64) for x in b.column("shared").to_pylist()]
            if not data:
                continue
            key, sizes, far = b.column("key").to_numpy(), b.column("n").to_numpy(), np.array(b.column("far").to_pylist())
            r = Region([*data, *(x[2] for x in block)], [*sizes, *(x[1] for x in block)], percent)
            out = set()
            for i, (k, _, _, f) in enumerate(block, len(data)):
                idx = np.flatnonzero((np.abs(far - np.array(f)) <= eps).all(axis=1) & (key != k))
                for j in idx[r.linked(i, idx, r.overlap(i, idx))]:
                    out.add((int(k), int(key[j])))
            if out:
                a, c = zip(*sorted(out))
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(c, pa.int64())], names=["a", "b"])

    return run


def large_region(rows: DataFrame, percent: int = PERCENT, pivots: int = 12, rounds: int = 6, block_bytes: int = 8 << 20) -> DataFrame:
    """Links (a, b) that connect a region's classes, found by all tasks. Expects key, n, shared."""
    schema = "key long, n long, shared binary, far array<double>, near array<long>"
    rows = rows.select("key", "n", "shared", F.array().cast("array<double>").alias("far"), F.array().cast("array<long>").alias("near"))
    for _ in range(rounds):  # every round's pivots are rows that no pivot reached before
        chosen = rows.where(F.size("near") == 0).orderBy(F.xxhash64("key"), "key").limit(pivots).select("key", "n", "shared").collect()
        if not chosen:
            break
        rows = staged(rows.mapInArrow(_to_pivots([(p.key, p.n, np.frombuffer(bytes(p.shared), np.uint64)) for p in chosen], percent), schema), "region")
    edges = rows.select(F.col("key").alias("a"), F.explode("near").alias("b"))
    left = rows.where(F.size("near") == 0)
    total = left.agg(F.sum(F.octet_length("shared") + 64)).first()[0] or 0
    blocks = math.ceil(total / block_bytes)
    for k in range(blocks):  # one block at a time is with the driver and the tasks
        block = [(r.key, r.n, np.frombuffer(bytes(r.shared), np.uint64), r.far) for r in left.where(F.pmod(F.xxhash64("key", F.lit(5)), F.lit(blocks)) == k).collect()]
        edges = edges.union(rows.select("key", "n", "shared", "far").mapInArrow(_to_block(block, percent), "a long, b long"))
    # Rows between two pivots' balls: attached rows of different pivots may be linked as well.
    roots = components(edges.where("a <> b"))
    tagged = rows.join(roots, rows["key"] == roots["node"], "left").select("key", "n", "shared", "far", F.coalesce("root", "key").alias("root"))
    sizes = tagged.groupBy("root").agg(F.count(F.lit(1)).alias("m"), F.sum(F.octet_length("shared") + 64).alias("bytes")).orderBy(F.desc("m"), "root")
    main = sizes.first()
    if main and sizes.count() > 1:
        others = staged(tagged.where(F.col("root") != main.root), "others")
        total = others.agg(F.sum(F.octet_length("shared") + 64)).first()[0] or 0
        blocks = math.ceil(total / block_bytes)
        for k in range(blocks):
            block = [(r.key, r.n, np.frombuffer(bytes(r.shared), np.uint64), r.far) for r in others.where(F.pmod(F.xxhash64("key", F.lit(6)), F.lit(blocks)) == k).collect()]
            edges = edges.union(rows.select("key", "n", "shared", "far").mapInArrow(_to_block(block, percent), "a long, b long"))
    return staged(edges.where("a <> b").distinct(), "links")


def parts_for(docs: DataFrame) -> int:
    """Parts that shingles are dealt to: the session's, or one for every 16 MB that is scanned, 2^16 at most (1.6 GB of text each at 100 TB).

    A part is a group of rows, not a shuffle partition, so many parts share a partition.
    """
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return min(1 << 16, max(2, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(size, 1 << 50) >> 24))


def linked(docs: DataFrame, k: int = WORDS, percent: int = PERCENT, region_bytes: int = 24 << 20) -> tuple[DataFrame, DataFrame]:
    """Rows (doc_id, tag, n_shingles, key) of all documents, and the root of every class (key) that is not its own. Expects doc_id, text, tag."""
    docs = fixed_order(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("tag").cast("long").alias("tag")))
    parts = parts_for(docs)
    classes = staged(docs.mapInArrow(_classes(k), "doc_id long, tag long, n_shingles long, key long"), "classes")
    dealt = docs.select("text").mapInArrow(_spread(k, parts), "part int, run long, blob binary")
    shared = dealt.groupBy("part").applyInArrow(_count_shared(parts), RETURNED)
    rest = shared.groupBy("home").applyInArrow(_survivors(parts, percent), "key long, n long, shared binary")
    rest = staged(rest.groupBy("key").agg(F.first("n").alias("n"), F.first("shared").alias("shared")), "survivors")  # runs of several tasks may hold one class
    prefixes = rest.mapInArrow(_prefixes(parts, percent), "part int, s binary, k binary, n binary, small binary")
    regions = components(prefixes.groupBy("part").applyInArrow(_ties(percent), "a long, b long"))
    regions = staged(regions.withColumnRenamed("root", "region"), "regions")
    members = staged(rest.join(regions, rest["key"] == regions["node"]).select("region", "key", "n", "shared"), "members")
    sizes = members.groupBy("region").agg(F.sum(F.octet_length("shared") + 64).alias("bytes"))
    large = [r.region for r in sizes.where(F.col("bytes") > region_bytes).select("region").collect()]  # few: each is over region_bytes
    small = members.where(~F.col("region").isin(large)) if large else members
    joined = small.withColumn("bucket", F.pmod(F.xxhash64("region"), F.lit(parts))).groupBy("bucket").applyInArrow(_join_regions(percent), "key long, root long")
    for region in large:
        links = components(large_region(members.where(F.col("region") == region), percent))
        joined = joined.union(links.select(F.col("node").alias("key"), "root"))
    return classes, staged(joined.where("key <> root").select("key", "root"), "roots")


def grouped(classes: DataFrame, roots: DataFrame) -> DataFrame:
    """The rows with `first`: the least (doc_id, tag) of their component; null for rows with an empty set.

    Sums go from rows to classes and from classes to components, so a hot class or
    component is one row before anything is joined back to it.
    """
    per = classes.where("key is not null").groupBy("key").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "tag")).alias("least"))
    per = per.join(roots, "key", "left").withColumn("root", F.coalesce("root", "key"))
    per = staged(per, "class-roots")
    per = with_value(per.drop("least"), per.groupBy("root").agg(F.min("least").alias("least")), "root")
    return with_value(classes, per.select("key", F.struct("least.doc_id", "least.tag").alias("first")), "key")


def linked_components(docs: DataFrame, k: int = WORDS, percent: int = PERCENT, region_bytes: int = 24 << 20) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable by links). Expects doc_id, text."""
    rows = grouped(*linked(docs.select("doc_id", "text", F.lit(0).alias("tag")), k, percent, region_bytes))
    return rows.select("doc_id", "n_shingles", F.coalesce("first.doc_id", "doc_id").alias("component_id"))


def op3(spark, sf_dir: str) -> DataFrame:
    """Every document with the size of its shingle set and its component."""
    return linked_components(table(spark, sf_dir, "documents"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """One document of each component, with its own columns: the least by id (null last), then by its text's hash.

    Rows that repeat an id and a text are one document, and the least of them by its columns' JSON stays.
    Documents with an empty set stay, all of them.
    """
    own, (doc_id, text) = private(docs, "doc_id", "text")
    columns = own.columns
    own = own.withColumns({"doc_id": F.col(doc_id).cast("long"), "text": F.col(text).cast("string")}).withColumn("tag", F.xxhash64("text"))
    rows = grouped(*linked(own.select("doc_id", "text", "tag"))).where("key is not null")
    gone = rows.where(~F.struct("doc_id", "tag").eqNullSafe(F.col("first"))).select(F.col("doc_id").alias("gone_id"), F.col("tag").alias("gone_tag")).distinct()
    same = lambda a, b: F.col("doc_id").eqNullSafe(F.col(a)) & (F.col("tag") == F.col(b))
    left = own.join(gone, same("gone_id", "gone_tag"), "left_anti")
    again = rows.groupBy("doc_id", "tag").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("doc_id").alias("again_id"), F.col("tag").alias("again_tag"))
    again = staged(again, "repeated")
    if again.limit(1).count():
        one = left.join(again, same("again_id", "again_tag"), "left_semi").withColumn("row", F.struct(*columns))
        one = one.groupBy("doc_id", "tag").agg(F.min_by("row", F.to_json("row")).alias("row")).select("row.*")
        left = left.join(again, same("again_id", "again_tag"), "left_anti").select(*columns).union(one)
    return public(left, docs.columns)
