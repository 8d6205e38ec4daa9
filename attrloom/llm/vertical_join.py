"""Exact Jaccard self-join on word shingles with a vertically cut order, and its connected components.

1. Sets: distinct five-word shingles as 64-bit numbers. Documents with equal sets form a class, known by a 64-bit
   digest; from here on a class is one set.
2. Short prefixes: each set shows the third of its shingles with the lowest numbers. Two linked sets must have more
   than a twelfth of the smaller shown there in common, so a set of ``n`` that shares no more than ``n / 16`` of what it
   shows has no link. A task sends one row for each shingle it saw.
3. The sets left are laid out whole. Shingles of one set only are dropped; a set with under three quarters left has no
   link. The rest are put in one global order, rare ones first (counts saturate, so that a run needs bounded memory).
4. Prefixes in this order meet in buckets. First each bucket's members are proposed to its first one. Then, in rounds, sets
   outside a bucket's largest component are proposed to the nearest of some of its members, a pair for each set and
   bucket; buckets of one component are closed. When a round closes few more, all pairs left across components are
   proposed. Proposals pass the size bound and a bound from parity bitmaps (each differing bit stands for a differing
   shingle). Both bounds are exact.
5. Vertical cut: the order is cut into contiguous fragments, overlaps of a proposed pair are counted fragment by fragment,
   and summed per pair. The threshold is held in whole numbers.

Pairs inside a component are never listed, so that large groups cost rows in proportion to their size, not its square.
Buckets larger than ``BLOCK`` are cut in blocks, so that no task holds a whole bucket. Counts that saturate change the
order among the commonest shingles alone, which is a global order all the same.

Edge cases. Null, empty and blank texts: no shingles, linked with nothing, own id as component. Fewer than five words:
the whole sequence is the one shingle. Repeated ids: each row has its set; a component is named by the smallest id in
it. Null ids take part and are named by others, if there are any. No rows: no rows. Very long texts are held one at a time. Extra
columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import read, saved
from attrloom.llm.hashing import Words, bounds, mix64, pieces, shingles

PERCENT = 75
WIDTH = 5
FRAGMENTS = 4
SATURATE = 1 << 20
BLOCK = 4096
BITMAP_WORDS = 16  # 1,024 parity bits
TRIES = 64
#: Rounds go on while each leaves less than this share of the open members.
STALLED = 0.9
UNNAMED = 2**62  # labels from here on stand for classes without an id
#: Proven bounds: ids up to this many are broadcast (16 bytes each), shown rows up to this many meet in one part.
BROADCAST_IDS, PART_ROWS, FLUSH_ROWS = 2_000_000, 1_000_000, 1_000_000


def doc_sets(column: pa.Array, words: Words) -> Iterator[tuple[int, np.ndarray]]:
    """Each text's position and its sorted distinct shingles."""
    for a, b, data, starts in pieces(column):
        w, owner = words(data, starts)
        s, of = shingles(w, owner, b - a, WIDTH)
        at = bounds(of, b - a)
        for i in range(b - a):
            yield a + i, np.unique(s[at[i] : at[i + 1]])


def set_id(s: np.ndarray) -> int:
    return int(mix64(np.array([mix64(s).sum(dtype=np.uint64) + np.uint64(len(s))]))[0].astype(np.int64))


def _table(**columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({k: v if isinstance(v, pa.Array) else pa.array(v) for k, v in columns.items()})


def _sets(batches):
    words = Words()
    for batch in batches:
        n, sid = np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows, np.int64)
        for i, s in doc_sets(batch.column(1), words):
            n[i], sid[i] = len(s), set_id(s)
        yield _table(doc_id=batch.column(0), place=batch.column(2), n=n, sid=sid)


def _shown(n_parts: int):
    """Rows ``(part, h, sid)`` as arrays; a shingle that several sets of the task show counts for them here, and is sent
    once. Part -1 has the sets that the task has counted itself."""

    def flush(hs, sids):
        h, sid = np.concatenate(hs), np.concatenate(sids)
        order = np.argsort(h, kind="stable")
        h, sid = h[order], sid[order]
        first = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
        size = np.diff(np.append(first, len(h)))
        shared = np.repeat(size > 1, size)
        h, one = h[first], np.where(size > 1, 0, sid[first])  # 0: known to be shared already
        part = (h % np.uint64(n_parts)).astype(np.int64)
        order = np.argsort(part, kind="stable")
        cuts = np.searchsorted(part[order], np.arange(n_parts + 1))
        h, one = h[order], one[order]
        rows = [(p, h[a:b].tobytes(), one[a:b].tobytes()) for p, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)) if b > a]
        ids, c = np.unique(sid[shared], return_counts=True)
        if len(ids):
            rows.append((-1 - int(ids[0] % n_parts), c.astype(np.int64).tobytes(), ids.tobytes()))
        return pa.RecordBatch.from_pydict({"part": pa.array([r[0] for r in rows], pa.int64()), "h": pa.array([r[1] for r in rows], pa.binary()), "sid": pa.array([r[2] for r in rows], pa.binary())})

    def run(batches):
        words, hs, sids, held, seen = Words(), [], [], 0, set()
        for batch in batches:
            for _, s in doc_sets(batch.column(0), words):
                if not len(s) or (sid := set_id(s)) in seen:
                    continue
                seen.add(sid)
                hs.append(s[: len(s) // 3 + 1])
                sids.append(np.full(len(hs[-1]), sid, np.int64))
                held += len(hs[-1])
                if held >= FLUSH_ROWS:
                    yield flush(hs, sids)
                    hs, sids, held, seen = [], [], 0, set()
        if hs:
            yield flush(hs, sids)

    return run


def _shared_counts(n_parts: int):
    """For one part: how many shingles each set shows that another set shows too, as arrays for each class of sets."""

    def run(table: pa.Table) -> pa.Table:
        ids, c = _counts(table)
        group = ids % n_parts
        order = np.argsort(group, kind="stable")
        ids, c, group = ids[order], c[order], group[order]
        cuts = np.searchsorted(group, np.arange(n_parts + 1))
        rows = [(g, ids[a:b].tobytes(), c[a:b].tobytes()) for g, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)) if b > a]
        return pa.table({"group": pa.array([r[0] for r in rows], pa.int64()), "sids": pa.array([r[1] for r in rows], pa.binary()), "cs": pa.array([r[2] for r in rows], pa.binary())})

    return run


def _enough(classes: pa.Table, counts: pa.Table) -> pa.Table:
    """The sets of a class that share enough of what they show to have a link."""
    if not counts.num_rows:
        return classes.slice(0, 0).select(["rep", "place", "sid", "n"])
    ids, inv = np.unique(np.concatenate([np.frombuffer(b, np.int64) for b in counts.column("sids").to_pylist()]), return_inverse=True)
    total = np.bincount(inv, np.concatenate([np.frombuffer(b, np.int64) for b in counts.column("cs").to_pylist()]), len(ids))
    sid, n = classes.column("sid").to_numpy(), classes.column("n").to_numpy()
    at = np.minimum(np.searchsorted(ids, sid), len(ids) - 1)
    return classes.filter(pa.array((ids[at] == sid) & (16 * total[at] > n))).select(["rep", "place", "sid", "n"])


def _counts(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    blobs = [np.frombuffer(b, np.int64) for b in table.column("sid").to_pylist()]
    sid = np.concatenate(blobs)
    if table.column("part")[0].as_py() < 0:
        c = np.concatenate([np.frombuffer(b, np.int64) for b in table.column("h").to_pylist()])
        ids, inv = np.unique(sid, return_inverse=True)
        return ids, np.bincount(inv, c, len(ids)).astype(np.int64)
    h = np.concatenate([np.frombuffer(b, np.uint64) for b in table.column("h").to_pylist()])
    order = np.lexsort((sid, h))
    h, sid = h[order], sid[order]
    new = np.concatenate(([True], h[1:] != h[:-1]))
    keep = new | np.concatenate(([True], sid[1:] != sid[:-1]))
    h, sid = h[keep], sid[keep]  # a set may be in several tasks
    first = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1]))) if len(h) else np.empty(0, np.int64)
    size = np.diff(np.append(first, len(h)))
    ids, c = np.unique(sid[np.repeat(size > 1, size) & (sid != 0)], return_counts=True)
    return ids, c.astype(np.int64)


def _laid_out(batches):
    """``(h, sid)`` of the sets asked for; a text that has another set by now (a repeated id) is passed over."""
    words = Words()
    for batch in batches:
        want, seen = batch.column(1).to_pylist(), set()
        for i, s in doc_sets(batch.column(0), words):
            if len(s) and set_id(s) == want[i] and want[i] not in seen:
                seen.add(want[i])
                yield _table(h=s.view(np.int64), sid=np.full(len(s), want[i], np.int64))


def _runs(batches):
    """Reads rows sorted by ``(h, sid)``; gives ``(sid, df, h)`` for shingles of two sets or more, ``df`` saturating."""
    now, ids, last = None, [], None
    out_s, out_d, out_h = [], [], []

    def close():
        if now is not None and (df := sum(map(len, ids))) > 1:
            out_s.extend(ids)
            out_d.append(np.full(df, df, np.int64))
            out_h.append(np.full(df, now, np.int64))

    full = False  # the run is past saturation: its rows go out as they come
    for batch in batches:
        h, sid = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        if not len(h):
            continue
        keep = np.ones(len(h), bool)
        keep[1:] = (h[1:] != h[:-1]) | (sid[1:] != sid[:-1])
        keep[0] = (h[0], sid[0]) != last
        last = (h[-1], sid[-1])
        h, sid = h[keep], sid[keep]
        if not len(h):
            continue
        first = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
        size = np.diff(np.append(first, len(h)))
        # runs that lie wholly inside the batch, by array operations
        inner = np.ones(len(first), bool)
        inner[[0, -1]] = False
        many = inner & (size > 1)
        pick = np.repeat(many, size)
        out_s.append(sid[pick])
        out_d.append(np.repeat(size[many], size[many]))
        out_h.append(h[pick])
        for k in {0, len(first) - 1} if len(first) > 1 else {0}:
            a, b = first[k], first[k] + size[k]
            if now is None or h[a] != now:
                if not full:
                    close()
                now, ids, full = h[a], [], False
            if full:
                out_s.append(sid[a:b])
                out_d.append(np.full(b - a, SATURATE, np.int64))
                out_h.append(h[a:b])
                continue
            ids.append(sid[a:b])
            if (held := sum(map(len, ids))) >= SATURATE:
                out_s.extend(ids)
                out_d.append(np.full(held, SATURATE, np.int64))
                out_h.append(np.full(held, now, np.int64))
                ids, full = [], True
        if sum(map(len, out_s)) > 100_000:
            yield _table(sid=np.concatenate(out_s), df=np.minimum(np.concatenate(out_d), SATURATE), h=np.concatenate(out_h))
            out_s, out_d, out_h = [], [], []
    if not full:
        close()
    if out_s:
        yield _table(sid=np.concatenate(out_s), df=np.minimum(np.concatenate(out_d), SATURATE), h=np.concatenate(out_h))


def _bitmaps(batches):
    """Parity bitmaps beside the sets: bit ``b`` is the parity of how many shingles fall on it."""
    for batch in batches:
        rows = []
        for l in batch.column("l"):
            x = mix64(l.values.field("h").to_numpy(zero_copy_only=False).view(np.uint64)) % np.uint64(64 * BITMAP_WORDS)
            odd = (np.bincount(x.astype(np.int64), minlength=64 * BITMAP_WORDS) & 1).astype(np.uint8)
            rows.append(np.packbits(odd).tobytes())
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(rows, pa.binary())], names=[*batch.schema.names, "bits"])


class _Members:
    """Members of buckets as arrays."""

    NAMES = ("h", "i", "j", "side", "sid", "comp", "main", "n", "only")

    def __init__(self, cols: dict[str, np.ndarray]) -> None:
        self.cols = cols

    @classmethod
    def of(cls, batch: pa.RecordBatch) -> _Members:
        bits = batch.column("bits")
        data = np.frombuffer(bits.buffers()[2], np.uint64) if len(bits) else np.empty(0, np.uint64)
        at = np.frombuffer(bits.buffers()[1], np.int32)[bits.offset] // 8 if len(bits) else 0
        names = [c for c in cls.NAMES if c in batch.schema.names]
        return cls({c: batch.column(c).to_numpy(zero_copy_only=False) for c in names} | {"bits": data[at : at + BITMAP_WORDS * len(bits)].reshape(-1, BITMAP_WORDS)})

    def __getattr__(self, name: str) -> np.ndarray:
        return self.cols[name]

    def __len__(self) -> int:
        return len(self.cols["sid"])

    def part(self, at) -> _Members:
        return _Members({k: v[at] for k, v in self.cols.items()})

    def then(self, other: _Members) -> _Members:
        return _Members({k: np.concatenate((v, other.cols[k])) for k, v in self.cols.items()})

    def starts(self) -> np.ndarray:
        """Which rows begin a bucket's block."""
        new = np.ones(len(self), bool)
        new[1:] = False
        for k in ("h", "i", "j"):
            if k in self.cols:
                new[1:] |= self.cols[k][1:] != self.cols[k][:-1]
        return new


def _possible(x: _Members, i: np.ndarray, y: _Members, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether the sets ``i`` of ``x`` and ``j`` of ``y`` may be linked, by their sizes and by how many shingles they differ
    in at least: each differing bit stands for one, and what a set has besides its shared shingles differs."""
    m, k = x.n[i], y.n[j]
    apart = np.bitwise_count(x.bits[i] ^ y.bits[j]).sum(-1).astype(np.int64) + x.only[i] + y.only[j]
    best = (m + k - apart) // 2  # 2 * overlap <= m + k - apart, and union = m + k - overlap
    return (100 * best >= PERCENT * (m + k - best)) & (4 * np.minimum(m, k) >= 3 * np.maximum(m, k)), apart


def _pairs(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    both = np.unique(np.stack((np.minimum(a, b), np.maximum(a, b))), axis=1)
    return pa.RecordBatch.from_pydict({"a": both[0], "b": both[1]})


def _to_first(batches):
    """Rows sorted by block: each set of a block beside the block's first. Only that one is held."""
    head = None
    for batch in batches:
        if not batch.num_rows:
            continue
        x = _Members.of(batch)
        x = x if head is None else head.then(x)
        new = x.starts()
        first = np.maximum.accumulate(np.where(new, np.arange(len(x)), 0))
        rows = np.flatnonzero(~new)
        rows = rows[_possible(x, first[rows], x, rows)[0]]
        yield _pairs(x.sid[first[rows]], x.sid[rows])
        head = x.part(first[-1:])


def _blocks(batches):
    """Rows sorted by block, a block of bounded size at a time."""
    held = None
    for batch in batches:
        if not batch.num_rows:
            continue
        x = _Members.of(batch)
        x = x if held is None else held.then(x)
        cuts = np.append(np.flatnonzero(x.starts()), len(x))
        for a, b in zip(cuts[:-2], cuts[1:-1], strict=True):
            yield x.part(slice(a, b))
        held = x.part(slice(cuts[-2], None))
    if held is not None:
        yield held


def _flushed(found):
    """Pairs by the hundred thousand, each once a flush."""
    a, b, held = [], [], 0
    for x, y in found:
        a.append(x)
        b.append(y)
        held += len(x)
        if held > 100_000:
            yield _pairs(np.concatenate(a), np.concatenate(b))
            a, b, held = [], [], 0
    if held:
        yield _pairs(np.concatenate(a), np.concatenate(b))


def _to_largest(turn: int):
    """Each set outside its block's largest component beside the member of that component that looks nearest among
    ``TRIES`` drawn ones: at most a pair for each set and bucket."""

    def found(batches):
        for x in _blocks(batches):
            _, comp, size = np.unique(x.comp, return_inverse=True, return_counts=True)
            if len(size) < 2:
                continue
            most = int(np.argmax(size))
            pool, others = np.flatnonzero(comp == most), np.flatnonzero(comp != most)
            tries = min(TRIES, len(pool))
            for k in range(0, len(others), 256):
                i = others[k : k + 256]
                at = mix64(x.sid[i].view(np.uint64) + np.uint64(turn)) % np.uint64(len(pool))
                j = pool[(at.astype(np.int64)[:, None] + np.arange(tries) * max(1, len(pool) // tries)) % len(pool)]
                ok, apart = _possible(x, np.broadcast_to(i[:, None], j.shape), x, j)
                apart = np.where(ok, apart, np.iinfo(np.int64).max)
                best = apart.argmin(1)
                some = ok.any(1)
                yield x.sid[i[some]], x.sid[j[np.arange(len(i)), best][some]]

    return lambda batches: _flushed(found(batches))


def _across(batches):
    """All pairs of different components in a block: those of its left side are held, its right side passes by."""

    def found():
        left = None
        for batch in batches:
            if not batch.num_rows:
                continue
            x = _Members.of(batch)
            cuts = np.append(np.flatnonzero(x.starts()), len(x))
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                y = x.part(slice(a, b))
                same = left is not None and len(left) and all(left.cols[k][0] == y.cols[k][0] for k in ("h", "i", "j"))
                here = y.part(y.side == 0)
                left = left.then(here) if same else here
                right = y.part(y.side == 1)
                for k in range(0, len(right) if len(left) else 0, 4096):
                    r = right.part(slice(k, k + 4096))
                    for l in range(0, len(left), 32):
                        i, j = np.meshgrid(np.arange(l, min(l + 32, len(left))), np.arange(len(r)), indexing="ij")
                        # those of the largest component are on the right side alone; of others, each pair once
                        todo = (left.comp[i] != r.comp[j]) & ((r.comp[j] == r.main[j]) | (left.sid[i] < r.sid[j]))
                        i, j = i[todo], j[todo]
                        near = _possible(left, i, r, j)[0]
                        yield left.sid[i[near]], r.sid[j[near]]

    return _flushed(found())


def fragment_cuts(sets: DataFrame) -> list[float]:
    """Where the global order is cut: the median, over the sets, of the places that part each set's own share evenly."""
    place = lambda k: F.get("l", F.floor(F.size("l") * k / FRAGMENTS).cast("int"))
    row = sets.agg(*[F.percentile_approx(_order_key(place(k)), 0.5, 1000).alias(f"c{k}") for k in range(1, FRAGMENTS)]).first()
    return [float(c) for c in row if c is not None]


def _order_key(x) -> F.Column:
    """A number that does not fall along the global order."""
    return x["df"].cast("double") + x["h"].cast("double") / F.lit(2.0**64)


def count_overlaps(pairs: DataFrame, sets: DataFrame, cuts: list[float]) -> DataFrame:
    """Links among ``pairs(a, b)``: overlaps are counted fragment by fragment of the order, which ``cuts`` part, and summed
    per pair. ``sets`` has ``sid``, ``n`` and the shared shingles ``l`` in order."""
    ends = [None, *sorted(set(cuts)), None]

    def fragment(f: int, lo, hi):
        inside = lambda x: (F.lit(True) if lo is None else _order_key(x) >= lo) & (F.lit(True) if hi is None else _order_key(x) < hi)
        return F.struct(F.lit(f).alias("f"), F.transform(F.filter("l", inside), lambda x: x["h"]).alias("part"))

    cut = F.explode(F.array(*[fragment(f, lo, hi) for f, (lo, hi) in enumerate(zip(ends, ends[1:], strict=False))]))
    parts = sets.select("sid", "n", cut.alias("c")).select("sid", "n", "c.f", "c.part").where(F.size("part") > 0)
    left = parts.select(F.col("sid").alias("a"), F.col("n").alias("na"), "f", F.col("part").alias("pa"))
    right = parts.select(F.col("sid").alias("b"), F.col("n").alias("nb"), "f", F.col("part").alias("pb"))
    joined = pairs.join(left, "a").join(right, ["b", "f"])
    total = joined.groupBy("a", "b").agg(F.sum(F.size(F.array_intersect("pa", "pb"))).alias("o"), F.first("na").alias("na"), F.first("nb").alias("nb"))
    return total.where(f"100 * o >= {PERCENT} * (na + nb - o)").select("a", "b")


def components(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """``nodes(sid, label)`` with the smallest label that ``links(a, b)`` reach, as ``(sid, comp)``. Each round takes the
    smallest label around and then the label's own label, so that long chains take few rounds."""
    both = saved(links.union(links.select("b", "a")).toDF("a", "b").distinct())
    now = saved(nodes.select("sid", F.col("label").alias("comp")))
    while True:
        near = both.join(now.withColumnRenamed("sid", "b"), "b").groupBy("a").agg(F.min("comp").alias("near")).withColumnRenamed("a", "sid")
        new = saved(now.join(near, "sid", "left").select("sid", F.least("comp", F.coalesce("near", "comp")).alias("comp"), F.col("comp").alias("old")))
        # written, so that its size is known: broadcast when small, else a join whose hot labels Spark splits
        jump = saved(new.groupBy(F.col("old").alias("comp")).agg(F.min("comp").alias("to")).where("to < comp"))
        new = saved(new.join(jump, "comp", "left").select("sid", F.coalesce("to", "comp").alias("comp"), "old"))
        if not new.where("comp < old").limit(1).count():
            return new.select("sid", "comp")
        now = new.select("sid", "comp")


def merged(comps: DataFrame, links: DataFrame) -> DataFrame:
    """``comps(sid, comp)`` with the components that ``links(a, b)`` join made one; only those are walked."""
    ends = links.join(comps.toDF("a", "ca"), "a").join(comps.toDF("b", "cb"), "b").where("ca != cb")
    ends = saved(ends.select(F.least("ca", "cb").alias("a"), F.greatest("ca", "cb").alias("b")).distinct())
    if not ends.limit(1).count():
        return comps
    nodes = ends.select(F.explode(F.array("a", "b")).alias("sid")).distinct()
    met = components(nodes.withColumn("label", F.col("sid")), ends)
    return saved(comps.join(met.toDF("comp", "to"), "comp", "left").select("sid", F.coalesce("to", "comp").alias("comp")))


def _own(sid: str, size: F.Column) -> F.Column:
    """The block of a set in a bucket of ``size`` members."""
    return F.pmod(F.xxhash64(sid), F.greatest(F.lit(1), F.ceil(size / BLOCK))).cast("int")


def _place(text: F.Column) -> F.Column:
    """Where to find a text whose rows have no id."""
    return F.xxhash64(text)


def linked_sets(docs: DataFrame, sets: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame | None:
    """``(sid, comp)`` for classes that have a link to another class; None if no class can have one."""
    classes = saved(sets.where("n > 0").groupBy("sid").agg(F.min("doc_id").alias("rep"), F.min("place").alias("place"), F.first("n").alias("n")))
    shown = classes.agg(F.sum("n").alias("s")).first()["s"] or 0
    n_parts = 1 + int(shown) // 3 // PART_ROWS
    rows = docs.select(F.col(text).alias("text")).mapInArrow(_shown(n_parts), "part long, h binary, sid binary")
    counts = rows.repartition(n_parts + 1 if n_parts < 12 else n_parts, "part").groupBy("part").applyInArrow(_shared_counts(n_parts), "group long, sids binary, cs binary")
    grouped = classes.select(F.expr(f"pmod(sid, {n_parts})").alias("group"), "rep", "place", "sid", "n").groupBy("group")
    left = saved(grouped.cogroup(counts.groupBy("group")).applyInArrow(_enough, "rep long, place long, sid long, n long"))
    n_left = left.count()
    if n_left < 2:
        return None
    ids = left.select(F.col("rep").isNull().alias("none"), F.coalesce("rep", "place").alias("k"), "sid")
    asked = docs.select(F.col(key).isNull().alias("none"), F.coalesce(F.col(key).cast("long"), _place(F.col(text))).alias("k"), F.col(text).alias("text"))
    asked = asked.join(F.broadcast(ids) if n_left <= BROADCAST_IDS else ids, ["none", "k"])
    whole = asked.select("text", "sid").mapInArrow(_laid_out, "h long, sid long")
    ordered = whole.repartition("h").sortWithinPartitions("h", "sid").mapInArrow(_runs, "sid long, df long, h long")
    lists = ordered.groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("df", "h"))).alias("l")).join(left.select("sid", "n", "rep"), "sid")
    lists = lists.where(4 * F.size("l") >= 3 * F.col("n"))
    own = F.col("n") - F.size("l")
    n_prefix = F.greatest(F.lit(0), F.col("n") - F.ceil(3 * F.col("n") / 4) + 1 - own).cast("int")
    dense = lists.select("sid", "n", "rep", own.alias("only"), n_prefix.alias("n_prefix"), "l")
    dense = saved(dense.mapInArrow(_bitmaps, "sid long, n long, rep long, only long, n_prefix int, l array<struct<df:long,h:long>>, bits binary"))
    cuts = fragment_cuts(dense)
    prefix = F.slice("l", F.lit(1), F.col("n_prefix"))
    about = dense.select("sid", "n", "only", "bits")

    firsts = dense.select("sid", "n", "only", "bits", F.explode(prefix).alias("p")).select("sid", "n", "only", "bits", F.col("p.h").alias("h"), _own("sid", F.col("p.df")).alias("i"))
    firsts = firsts.repartition("h", "i").sortWithinPartitions("h", "i", "sid").mapInArrow(_to_first, "a long, b long")
    links = count_overlaps(saved(firsts.distinct()), dense, cuts)
    comps = merged(dense.select("sid", F.coalesce("rep", F.lit(UNNAMED) + F.shiftrightunsigned("sid", 2)).alias("comp")), links)

    inside, n_open, turn = dense.select("sid", F.explode(prefix).alias("p")).select("sid", F.col("p.h").alias("h")), None, 0
    while True:
        # buckets that still hold several components
        at = inside.select("h", "sid").join(comps, "sid")
        sizes = at.groupBy("h", "comp").agg(F.count("*").alias("c")).groupBy("h").agg(F.max(F.struct("c", "comp")).alias("top"), F.sum("c").alias("m"), F.count("*").alias("k"))
        sizes = sizes.where("k > 1").select("h", F.col("top.comp").alias("main"), "m", (F.col("m") - F.col("top.c")).alias("u"))
        inside = saved(at.join(sizes, "h"))
        was, n_open = n_open, inside.count()
        if not n_open:
            return comps
        if was is not None and n_open > STALLED * was:
            break
        turn += 1
        rows = inside.select("h", "sid", "comp", _own("sid", F.col("m")).alias("i")).join(about, "sid")
        rows = rows.repartition("h", "i").sortWithinPartitions("h", "i", "sid").mapInArrow(_to_largest(turn), "a long, b long")
        comps = merged(comps, count_overlaps(saved(rows.distinct()), dense, cuts))
        inside = inside.select("h", "sid")
    # all that is left to compare, exactly: sets outside the largest component of a bucket against all of the bucket
    i, j = _own("sid", F.col("u")), _own("sid", F.col("m"))
    last = lambda size: F.greatest(F.lit(0), F.ceil(size / BLOCK) - 1).cast("int")
    lefts = F.transform(F.sequence(F.lit(0), last(F.col("m"))), lambda k: F.struct(i.alias("i"), k.alias("j"), F.lit(0).alias("side")))
    rights = F.transform(F.sequence(F.lit(0), last(F.col("u"))), lambda k: F.struct(k.alias("i"), j.alias("j"), F.lit(1).alias("side")))
    grid = F.when(F.col("comp") != F.col("main"), F.concat(lefts, rights)).otherwise(rights)
    rows = inside.select("h", "sid", "comp", "main", F.explode(grid).alias("at")).select("h", "at.*", "sid", "comp", "main").join(about, "sid")
    rows = rows.repartition("h", "i", "j").sortWithinPartitions("h", "i", "j", "side", "sid").mapInArrow(_across, "a long, b long")
    return merged(comps, count_overlaps(saved(rows.distinct()), dense, cuts))


def joined(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``(doc_id, n_shingles, component_id)``, a row for each row of ``docs``."""
    sets = saved(docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"), F.when(F.col(key).isNull(), _place(F.col(text))).alias("place")).mapInArrow(_sets, "doc_id long, place long, n long, sid long"))
    comps = linked_sets(docs, sets, text, key)
    names = sets.where("n > 0").groupBy("sid").agg(F.min("doc_id").alias("rep"))
    if comps is not None:
        comps = comps.withColumn("comp", F.when(F.col("comp") < UNNAMED, F.col("comp")))
        names = names.join(comps, "sid", "left").select("sid", F.coalesce("comp", "rep").alias("rep"))
    df = sets.join(saved(names), "sid", "left")
    component = F.when(F.col("n") > 0, F.col("rep")).otherwise(F.col("doc_id"))
    return df.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"))


def one_each(docs: DataFrame) -> DataFrame:
    """The documents without those whose group has one of a smaller id; of rows that repeat an id and its text one stays.
    Rows without an id stay, as no decision can name them."""
    groups = saved(joined(docs))
    gone = groups.where("component_id < doc_id").select(F.col("doc_id").alias("_gone")).distinct()
    left = docs.join(gone, docs["doc_id"] == gone["_gone"], "left_anti")
    if groups.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count():
        again = left.where("doc_id is not null").dropDuplicates(["doc_id", "text"])
        left = again.unionByName(left.where("doc_id is null"))
    return left


def query(spark, sf_dir: str) -> DataFrame:
    return joined(read(spark, sf_dir, "documents"))
