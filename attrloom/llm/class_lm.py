"""Language-model scores by a class-based bigram model, with exchange clustering.

A word's probability is that of its class after the class before it, times the word's share of its class. The ``SEEDS``
most frequent words seed ``CLASSES`` classes by exchange on the driver: words move, one at a time, to the class that raises
the likelihood most, until none moves.
All other words start in classes by the size of their count. From there every word of the training texts, however rare,
is exchanged among all classes in distributed sweeps: its counts beside each class are summed over all blocks, and it
moves to the class that makes them likeliest under the classes as they were. Sweeps end when no word moves or the
likelihood rises by less than ``GAIN`` a token. The end of a text is a class of its own. Shares of a class are counts
less a discount, and what the discounts free is the probability that a word comes that training did not see: an equal part
of it for each of as many such words as training has words, and one. After such a word comes what comes after words seen once. Transitions are smoothed towards the classes' own shares.

All counts are exact and cover all training texts. Texts are read once, into blocks of bounded size: a block has its
distinct words, with their counts, and its texts as numbers of those words. Words travel to be summed as arrays, a row for
each block and part of the words, so that a common word costs its part a number a block; totals and classes travel back.
Only classes, their table of transitions and the seeds reach the driver.

Words are known by 64-bit numbers. Edge cases. Null, empty and blank texts: one token, the end. No training texts, or no
rows: every score is that of an unseen word, 0. Repeated ids and rows: each row has its own scores, and trains on its
own. A null id counts as the empty text under the checksum. Ties in clustering: the lower class. Extra columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import bucket_number, bucketed, dropped, read, saved
from attrloom.llm.hashing import Words, bounds, pieces

FOLDS, HELD_OUT = 7, 2
CLASSES, SEEDS = 64, 1024
#: Nats a training token that a sweep is to add for another one to follow.
GAIN = 1e-3
BANDS = 40
#: Words of blocks are dealt in parts by their numbers, of about so many each; at least so many parts.
PART_WORDS, LEAST_PARTS = 500_000, 24
PRIOR = 5.0
BLOCK_BYTES = 16_000_000
#: Bytes of input for each bucket of blocks.
BUCKET_BYTES = 128_000_000
#: The end of a text as a word; no other word has this number but by chance.
END = np.uint64(0xE5D0F7E57)


def _packed(numbers: np.ndarray, kind: str) -> bytes:
    """Numbers compressed byte by byte: the higher bytes are mostly 0."""
    x = np.ascontiguousarray(numbers, kind)
    return zstandard.compress(x.view(np.uint8).reshape(-1, x.itemsize).T.tobytes(), 3)


def _unpacked(data: bytes, kind: str) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(zstandard.decompress(data), np.uint8).reshape(size, -1).T).view(kind).ravel()


def _blocks(batches):
    """Texts as numbers of the block's words. A block ends before it has more than ``BLOCK_BYTES`` of text."""
    words, task, k = Words(), TaskContext.get().partitionId(), 0
    held: list[tuple] = []
    size = 0

    def block():
        w = np.concatenate([x[0] for x in held])
        n = np.concatenate([x[1] for x in held])
        train = np.repeat(~np.concatenate([x[3] for x in held]), n)
        names, inv, count = np.unique(w, return_inverse=True, return_counts=True)
        rank = np.argsort(-count, kind="stable")
        place = np.empty(len(rank), np.uint32)
        place[rank] = np.arange(len(rank), dtype=np.uint32)
        tokens = place[inv]
        c = np.bincount(tokens[train], minlength=len(names)).astype(np.int64)
        ids = [i for x in held for i in x[2]]
        return pa.RecordBatch.from_pydict(
            {
                "block": pa.array([(task << 32) | k], pa.int64()),
                "ids": pa.array([ids], pa.list_(pa.int64())),
                "held": pa.array([np.concatenate([x[3] for x in held]).tolist()], pa.list_(pa.bool_())),
                "n": pa.array([n.astype(np.int64).tolist()], pa.list_(pa.int64())),
                "tokens": pa.array([_packed(tokens, "<u4")], pa.binary()),
                "words": pa.array([names[rank].tobytes()], pa.binary()),
                "counts": pa.array([c.tobytes()], pa.binary()),
            }
        )

    for batch in batches:
        ids, out = batch.column(0).to_pylist(), batch.column(1).to_numpy(zero_copy_only=False)
        for a, b, data, starts in pieces(batch.column(2)):
            if held and size + len(data) > BLOCK_BYTES:
                yield block()
                held, size, k = [], 0, k + 1
            w, owner = words(data, starts)
            at = bounds(owner, b - a)
            # an end after each text
            held.append((np.insert(w, at[1:], END), np.diff(at) + 1, ids[a:b], out[a:b].astype(bool)))
            size += len(data)
    if held:
        yield block()


def _parted(names: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """The order that puts a block's words in parts, and where parts begin in it."""
    part = names.view(np.uint64) % np.uint64(parts)
    order = np.argsort(part, kind="stable")
    return order, np.searchsorted(part[order], np.arange(parts + 1))


def _rows(shape: str, rows: list[tuple]) -> pa.Table:
    kinds = {"long": pa.int64(), "binary": pa.binary(), "double": pa.float64()}
    fields = [f.split() for f in shape.split(", ")]
    cols = list(zip(*rows, strict=True)) or [[]] * len(fields)
    return pa.table([pa.array(c, kinds[k]) for c, (_, k) in zip(cols, fields, strict=True)], names=[f for f, _ in fields])


def _spread(parts: int):
    """Words and counts of each block, a row for each part that has some."""

    def run(batches):
        for batch in batches:
            for block, w, c in zip(*(batch.column(k).to_pylist() for k in ("block", "words", "counts")), strict=True):
                w, c = np.frombuffer(w, np.int64), np.frombuffer(c, np.int64)
                order, cuts = _parted(w, parts)
                rows = [(p, block, w[order[a:b]].tobytes(), c[order[a:b]].tobytes()) for p, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)) if b > a]
                yield from _rows("part long, block long, w binary, c binary", rows).to_batches()

    return run


TOTALS = "part long, block long, ids binary, c binary, cls binary, n long, v long, n1 long, n2 long"


def _totals(table: pa.Table) -> pa.Table:
    """For a part: each block gets numbers and totals of its words. Block -1 has the part's sums and commonest words."""
    ws = [np.frombuffer(x, np.int64) for x in table.column("w").to_pylist()]
    c = np.concatenate([np.frombuffer(x, np.int64) for x in table.column("c").to_pylist()])
    names, ids = np.unique(np.concatenate(ws), return_inverse=True)
    total = np.zeros(len(names), np.int64)
    np.add.at(total, ids, c)
    part, ends = table.column("part")[0].as_py(), np.cumsum([0, *map(len, ws)])
    rows = [
        (part, block, _packed(ids[a:b], "<u4"), _packed(total[ids[a:b]], "<i8"), None, None, None, None, None)
        for block, a, b in zip(table.column("block").to_pylist(), ends, ends[1:], strict=False)
    ]
    top = np.flatnonzero((total > 0) & (names != int(END)))
    top = top[np.lexsort((names[top], -total[top]))[:SEEDS]]
    rows.append((part, -1, names[top].tobytes(), total[top].tobytes(), None, int(total.sum()), int((total > 0).sum()), int((total == 1).sum()), int((total == 2).sum())))
    return _rows(TOTALS, rows)


def _commonest(batches):
    for batch in batches:
        for w, c in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            yield pa.RecordBatch.from_pydict({"w": np.frombuffer(w, np.int64), "c": np.frombuffer(c, np.int64)})


class Start:
    """Symbols that words have before the distributed sweeps: frequent words their own, others one for the size of their
    count, then a word not seen, and the end. ``of`` are the symbols' classes."""

    def __init__(self, frequent: np.ndarray) -> None:
        self.order = np.argsort(frequent)
        self.ranked = frequent[self.order]
        self.free = len(frequent)
        self.size = self.free + BANDS + 2
        self.of = np.arange(self.size)

    def symbols(self, w: np.ndarray, c: np.ndarray) -> np.ndarray:
        out = np.where(c > 0, self.free + np.minimum(BANDS - 1, np.log2(np.maximum(c, 1)).astype(np.int64)), self.size - 2)
        if self.free:
            at = np.minimum(np.searchsorted(self.ranked, w), self.free - 1)
            out = np.where(self.ranked[at] == w, self.order[at], out)
        return np.where(w == int(END), self.size - 1, out)


def _words(row: dict, state: pa.Table, start: Start, parts: int):
    """A block's words, and their totals and classes: those that training chose, or those they start in."""
    names = np.frombuffer(row["words"], np.int64)
    order, cuts = _parted(names, parts)
    total, cls, chosen = np.zeros(len(names), np.int64), np.zeros(len(names), np.int64), False
    for p, c, k in zip(*(state.column(x).to_pylist() for x in ("part", "c", "cls")), strict=True):
        at = order[cuts[p] : cuts[p + 1]]
        total[at] = _unpacked(c, "<i8")
        if k is not None:
            cls[at], chosen = _unpacked(k, "u1"), True
    return names, total, cls if chosen else start.of[start.symbols(names, total)]


def _trained(row: dict, cls: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a block's training texts, one after the other: the tokens, their classes, and the classes before and after."""
    n, held = np.array(row["n"], np.int64), np.array(row["held"], bool)
    tokens = _unpacked(row["tokens"], "<u4")[np.repeat(~held, n)].astype(np.int64)
    now = cls[tokens]
    # each text ends with the end, which also stands before the first
    before, after = np.empty_like(now), np.empty_like(now)
    if len(now):
        before[0], before[1:] = now[-1], now[:-1]
        after[-1], after[:-1] = now[0], now[1:]
    return tokens, now, before, after


def _pairs(start: Start, size: int, parts: int):
    """Bigrams of classes, ``size`` of them, a block at a time; of symbols while each is a class of its own."""

    def run(left: pa.Table, state: pa.Table) -> pa.Table:
        out = []
        for row in left.to_pylist():
            _, _, cls = _words(row, state, start, parts)
            _, now, before, _ = _trained(row, cls)
            out.append(np.unique(before * size + now, return_counts=True))
        k, n = (np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.empty(0, np.int64),) * 2
        return pa.table({"k": pa.array(k, pa.int64()), "n": pa.array(n, pa.int64())})

    return run


BESIDE = "part long, block long, ids binary, c binary, cls binary, sizes binary, sides binary, counts binary"


def _contexts(start: Start, m: int, parts: int):
    """For each word of a block, how often each class stands before and after it (a class after it counts from ``m``), a row
    for each part. The end has none."""

    def run(left: pa.Table, state: pa.Table) -> pa.Table:
        rows = []
        for row in left.to_pylist():
            names, total, cls = _words(row, state, start, parts)
            order, cuts = _parted(names, parts)
            tokens, _, before, after = _trained(row, cls)
            place = np.empty_like(order)
            place[order] = np.arange(len(order))
            inner = names[tokens] != int(END)
            key = place[tokens[inner]] * (2 * m)
            k, n = np.unique(np.concatenate((key + before[inner], key + m + after[inner])), return_counts=True)
            sizes = np.bincount(k // (2 * m), minlength=len(names)).astype(np.uint16)
            ends = np.concatenate(([0], np.cumsum(sizes, dtype=np.int64)))
            sides, n = (k % (2 * m)).astype(np.uint8), n.astype(np.uint32)
            ids = dict(zip(state.column("part").to_pylist(), state.column("ids").to_pylist(), strict=True))
            for p, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
                if b > a:
                    x, y, at = ends[a], ends[b], order[a:b]
                    rows.append((p, row["block"], ids[p], _packed(total[at], "<i8"), _packed(cls[at], "u1"), _packed(sizes[a:b], "<u2"), _packed(sides[x:y], "u1"), _packed(n[x:y], "<u4")))
        return _rows(BESIDE, rows)

    return run


def _kinds(m: int):
    """How many words each class has, for a part."""

    def run(table: pa.Table) -> pa.Table:
        ids, c, cls = _state(table)
        _, at = np.unique(ids, return_index=True)
        n = np.bincount(cls[at][c[at] > 0], minlength=m)
        return pa.table({"k": np.arange(m), "n": n.astype(np.int64)})

    return run


def _state(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Numbers, totals and classes of a part's words, block by block."""
    return tuple(np.concatenate([_unpacked(x, kind) for x in table.column(k).to_pylist()]).astype(np.int64) for k, kind in (("ids", "<u4"), ("c", "<i8"), ("cls", "u1")))


def _named(start: Start, parts: int):
    def run(left: pa.Table, state: pa.Table) -> pa.Table:
        out = [pa.table(dict(zip("wck", x, strict=True))) for x in (_words(row, state, start, parts) for row in left.to_pylist())]
        out = pa.concat_tables(out) if out else pa.table({k: pa.array([], pa.int64()) for k in "wck"})
        return out.rename_columns(["w", "c", "cls"])

    return run


def likelihood(table: np.ndarray) -> float:
    """Of the bigrams of classes with the words' shares, in nats, but for what no exchange changes."""
    log = lambda x: float((x * np.log(np.maximum(x, 1e-300))).sum())
    return log(table) - log(table.sum(0)) - log(table.sum(1))


def smoothed(table: np.ndarray) -> np.ndarray:
    """Probabilities of a class after a class."""
    m = len(table)
    share = (table.sum(0) + 1e-9) / (table.sum() + 1e-9 * m)
    return (table + PRIOR * share) / (table.sum(1, keepdims=True) + PRIOR)


STATE = "part long, block long, ids binary, c binary, cls binary, old binary, gain double"


def _moves(table: np.ndarray):
    """For a part: its words get the class that makes their neighbours likeliest, if likelier than the one they have
    (``old``). ``gain``, in the part's first row, is what that adds while the other words stay."""
    m = len(table)
    move, size = np.log(smoothed(table)), table.sum(0)
    weights = np.concatenate((move, move.T))  # by class before, then by class after, for each class the word may have
    own = np.where(size > 0, -np.log(np.maximum(size, 1)), -1e9)
    own[-2:] = -1e9  # not a word

    def run(beside: pa.Table) -> pa.Table:
        ids, c, cls = _state(beside)
        sizes, sides, counts = (np.concatenate([_unpacked(x, kind) for x in beside.column(k).to_pylist()]) for k, kind in (("sizes", "<u2"), ("sides", "u1"), ("counts", "<u4")))
        word = np.repeat(ids, sizes)
        order = np.argsort(word, kind="stable")
        word, sides, counts = word[order], sides[order], counts[order]
        n = int(ids.max()) + 1
        total, has = np.zeros(n, np.int64), np.zeros(n, np.int64)
        total[ids], has[ids] = c, cls
        to, gain = has.copy(), 0.0
        for a in range(0, n, 8192):
            b = min(n, a + 8192)
            x, y = np.searchsorted(word, (a, b))
            dense = np.bincount((word[x:y] - a) * (2 * m) + sides[x:y], counts[x:y], (b - a) * 2 * m).reshape(b - a, 2 * m)
            score = dense @ weights + total[a:b, None] * own
            best, i = score.argmax(1), np.arange(b - a)
            more = score[i, best] - score[i, has[a:b]]
            moved = (has[a:b] < m - 2) & (total[a:b] > 0) & (more > 1e-9)
            to[a:b][moved] = best[moved]
            gain += float(more[moved].sum())
        ends = np.cumsum([0, *(len(_unpacked(x, "u1")) for x in beside.column("cls").to_pylist())])
        chosen = to[ids]
        return _rows(
            STATE,
            [
                (p, block, i, t, _packed(chosen[a:b], "u1"), old, gain if a == 0 else 0.0)
                for p, block, i, t, old, a, b in zip(*(beside.column(k).to_pylist() for k in ("part", "block", "ids", "c", "cls")), ends, ends[1:], strict=False)
            ],
        )

    return run


def _encoder(start: Start, m: int, discount: float, parts: int):
    """Blocks with the totals and classes of their words, to texts as class symbols (plus ``m`` for words seen once) with
    the sums that need the totals."""

    def run(left: pa.Table, state: pa.Table) -> pa.Table:
        out = []
        for row in left.to_pylist():
            names, total, cls = _words(row, state, start, parts)
            symbol = np.where((total == 1) & (names != int(END)), cls + m, cls)
            tokens = _unpacked(row["tokens"], "<u4")
            at = np.concatenate(([0], np.cumsum(row["n"])[:-1]))
            add = lambda x: np.add.reduceat(x[tokens], at)
            known = np.log10(np.where(total > 0, total - discount, 1.0))
            for i, held, n, base, own, k, seq in zip(row["ids"], row["held"], row["n"], add(np.log10(total + 1.0)), add(known), add((total > 0).astype(np.int64)), np.split(symbol[tokens].astype(np.uint8), at[1:]), strict=True):
                out.append((i, held, n, float(base), float(own), int(k), seq.tobytes()))
        cols = list(zip(*out, strict=True)) or [[]] * 7
        kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.float64(), pa.float64(), pa.int64(), pa.binary()]
        return pa.table([pa.array(x, k) for x, k in zip(cols, kinds, strict=True)], names=["doc_id", "held_out", "n_tokens", "base", "own", "n_known", "seq"])

    return run


def _joined(column: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Symbols of a batch's texts, the symbol before each (an end before the first), and where texts begin."""
    data = [np.frombuffer(x, np.uint8) for x in column.to_pylist()]
    now = np.concatenate(data).astype(np.int64)
    at = np.concatenate(([0], np.cumsum([len(x) for x in data])[:-1]))
    before = np.empty_like(now)
    before[1:] = now[:-1]
    before[at] = end
    return now, before, at


def _bigrams(n_symbols: int, end: int):
    def run(batches):
        held: dict[int, int] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            now, before, _ = _joined(batch.column(0), end)
            k, n = np.unique(before * n_symbols + now, return_counts=True)
            for a, b in zip(k.tolist(), n.tolist(), strict=True):
                held[a] = held.get(a, 0) + b
        yield pa.RecordBatch.from_pydict({"k": pa.array(list(held), pa.int64()), "n": pa.array(list(held.values()), pa.int64())})

    return run


def exchange(n: np.ndarray, free: int, classes: int = CLASSES) -> np.ndarray:
    """Classes of ``len(n)`` symbols from their table of bigram counts. The first ``free`` symbols, in the order of count,
    are exchanged among ``classes`` classes until a sweep adds less than ``GAIN`` a token; each of the others keeps a class of
    its own."""
    s = len(n)
    k = min(classes, free)
    of = np.concatenate((np.arange(free) % max(1, k), k + np.arange(s - free))).astype(np.int64)
    m = k + s - free
    table = np.zeros((m, m))
    np.add.at(table, (of[:, None], of[None, :]), n)
    log = lambda x: x * np.log(np.maximum(x, 1e-300))  # noqa: E731  0 log 0 = 0
    slack = 1e-9 * max(1.0, float(n.sum()))  # nats: what rounding may feign, so that the likelihood rises with each move
    while True:
        before = likelihood(table)
        for w in range(free):
            right, left = np.bincount(of, n[w], m), np.bincount(of, n[:, w], m)
            both = n[w, w]
            a = of[w]
            right[a] -= both
            left[a] -= both
            table[a] -= right
            table[:, a] -= left
            table[a, a] -= both
            # what each class gains in sum(n log n) over its row and column, less twice over the margins
            rows, cols = table[:k], table[:, :k].T
            gain = (log(rows + right) - log(rows)).sum(1) + (log(cols + left) - log(cols)).sum(1)
            d = np.arange(k)
            diagonal = table[d, d]
            gain += log(diagonal + right[d] + left[d] + both) - log(diagonal + right[d]) - log(diagonal + left[d]) + log(diagonal)
            r, c = table.sum(1)[:k], table.sum(0)[:k]
            gain -= log(r + right.sum() + both) - log(r) + log(c + left.sum() + both) - log(c)
            b = int(np.argmax(np.where(gain >= gain.max() - slack, 1, 0)))
            if gain[a] >= gain[b] - slack:
                b = a
            of[w] = b
            table[b] += right
            table[:, b] += left
            table[b, b] += both
        if likelihood(table) <= before + max(slack, GAIN * n.sum()):
            return of


class Model:
    """Log10 probabilities of a symbol after a symbol, but for the words' own counts."""

    def __init__(self, bigrams: np.ndarray, free: int, types: np.ndarray, discount: float, of: np.ndarray | None = None, once: np.ndarray | None = None, unseen_words: int = 1) -> None:
        """``types``: how many words have each symbol. What is freed falls to ``unseen_words`` words in equal parts. The last two symbols are a word not seen, and the end. ``of``: the
        symbols' classes, where known. ``once``: counts of classes after words seen once; else the row of symbol ``free``."""
        s = len(bigrams)
        unseen = s - 2
        of = exchange(bigrams, free) if of is None else of
        m = int(of.max()) + 1
        table, kinds = np.zeros((m, m)), np.bincount(of, types, m)
        np.add.at(table, (of[:, None], of[None, :]), bigrams)
        of_class, total = table.sum(0), table.sum()
        move = smoothed(table)
        if once is None:
            move[of[unseen]] = move[of[free]]  # after an unseen word as after one seen once
        else:
            share = (of_class + 1e-9) / (total + 1e-9 * m)
            move[of[unseen]] = (once + PRIOR * share) / (once.sum() + PRIOR)
        size = np.maximum(of_class, 1e-300)
        freed = np.where(of_class > 0, discount * kinds / size, 0.0)
        new = np.log10(np.maximum((move * freed).sum(1), 1e-300)) if total else np.zeros(m)
        self.table = np.log10(move) - np.log10(size)
        self.table[:, of[unseen]] = new - np.log10(unseen_words)
        self.of, self.end = of, s - 1


def _scored(model: Model, train_tokens: int, vocabulary: int):
    floor = np.log10(train_tokens + vocabulary + 1.0)

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            now, before, at = _joined(batch.column(batch.schema.get_field_index("seq")), model.end)
            score = np.add.reduceat(model.table[model.of[before], model.of[now]], at) + batch.column("own").to_numpy()
            n = batch.column("n_tokens").to_numpy()
            yield pa.RecordBatch.from_pydict(
                {k: batch.column(k) for k in ("doc_id", "held_out", "n_tokens", "n_known")}
                | {"train_tokens": np.full(len(n), train_tokens), "base_score": batch.column("base").to_numpy() - n * floor, "score": score, "perplexity": 10.0 ** (-score / n)}
            )

    return run


@dataclass
class Fitted:
    """What training gives: texts as symbols of classes, ``words(w, c, cls)``, the model, and counts of tokens and words."""

    coded: DataFrame
    words: DataFrame
    model: Model
    n: int
    v: int


def fitted(docs: DataFrame, text: str = "text", key: str = "doc_id") -> Fitted:
    """Learns from the training texts among ``docs``, and codes all texts."""
    i = F.col(key)
    fold = F.crc32(F.coalesce(i.cast("string"), F.lit(""))) % FOLDS
    rows = docs.select(i.cast("long").alias("doc_id"), (fold == HELD_OUT).alias("held"), F.col(text).alias("text"))
    shape = "block long, ids array<long>, held array<boolean>, n array<long>, tokens binary, words binary, counts binary"
    # each sweep meets the blocks twice, in place
    blocks = bucketed(rows.mapInArrow(_blocks, shape), "block", bucket_number(docs, BUCKET_BYTES), compression="zstd")
    n_rows = blocks.agg(F.sum(F.octet_length("words") / 8).alias("n")).first()["n"] or 0
    parts = max(LEAST_PARTS, 1 + int(n_rows) // PART_WORDS)
    spread = blocks.select("block", "words", "counts").mapInArrow(_spread(parts), "part long, block long, w binary, c binary")
    totals = saved(spread.groupBy("part").applyInArrow(_totals, TOTALS), compression="zstd")
    sums = totals.where("block = -1")
    t = sums.agg(*[F.sum(k).alias(k) for k in ("n", "v", "n1", "n2")]).first()
    n, v, n1, n2 = (int(t[k] or 0) for k in ("n", "v", "n1", "n2"))
    discount = min(0.95, max(0.05, n1 / (n1 + 2 * n2))) if n1 else 0.05
    common = sums.select("ids", "c").mapInArrow(_commonest, "w long, c long").orderBy(F.desc("c"), "w").limit(SEEDS)
    start = Start(common.toPandas()["w"].to_numpy(np.int64))

    def with_blocks(of: DataFrame, body, shape: str, columns: tuple[str, ...] = ("held", "n", "tokens", "words")) -> DataFrame:
        return blocks.select("block", *columns).groupBy("block").cogroup(of.select("part", "block", "ids", "c", "cls").groupBy("block")).applyInArrow(body, shape)

    def summed(pairs: DataFrame, size: int) -> np.ndarray:
        got, out = pairs.groupBy("k").agg(F.sum("n").alias("n")).toPandas(), np.zeros(size * size)
        out[got["k"].to_numpy(np.int64)] = got["n"].to_numpy(float)
        return out.reshape(size, size)

    now = totals.where("block >= 0")
    pairs = saved(with_blocks(now, _pairs(start, start.size, parts), "k long, n long").groupBy("k").agg(F.sum("n").alias("n")))
    start.of = exchange(summed(pairs, start.size), start.free)
    m = int(start.of.max()) + 1
    moved, was = None, -np.inf
    while True:
        table = summed(with_blocks(now, _pairs(start, m, parts), "k long, n long"), m)
        new = likelihood(table)
        if new < was:  # the sweep made it worse: the classes before it stay
            now = moved.withColumn("cls", F.col("old"))
            break
        if moved is not None and new < was + GAIN * n:
            break
        then, moved = totals if moved is None else moved, saved(with_blocks(now, _contexts(start, m, parts), BESIDE).groupBy("part").applyInArrow(_moves(table), STATE))
        now = moved
        dropped(then)
        if not now.agg(F.sum("gain").alias("g")).first()["g"]:
            break
        was = new
    state = now.select("part", "block", "ids", "c", "cls")
    shape = "doc_id long, held_out boolean, n_tokens long, base double, own double, n_known long, seq binary"
    coded = saved(with_blocks(state, _encoder(start, m, discount, parts), shape, ("ids", "held", "n", "tokens", "words")), compression="zstd")
    pairs = summed(coded.where("not held_out").select("seq").mapInArrow(_bigrams(2 * m, m - 1), "k long, n long"), 2 * m)
    types = np.zeros(m)
    for r in state.groupBy("part").applyInArrow(_kinds(m), "k long, n long").groupBy("k").agg(F.sum("n").alias("n")).collect():
        types[r["k"]] = r["n"]
    pairs = pairs[:, :m] + pairs[:, m:]
    model = Model(pairs[:m] + pairs[m:], start.free, types, discount, np.arange(m), pairs[m:].sum(0), v + 1)
    model.of = np.concatenate((model.of, model.of))
    model.end = m - 1
    return Fitted(coded, with_blocks(state, _named(start, parts), "w long, c long, cls long", ("words",)).where("c > 0").distinct(), model, n, v)


def scored(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """A row of scores for each row of ``docs``."""
    fit = fitted(docs, text, key)
    out = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, perplexity double"
    return fit.coded.mapInArrow(_scored(fit.model, fit.n, fit.v), out)


def query(spark, sf_dir: str) -> DataFrame:
    return scored(read(spark, sf_dir, "documents"))
