"""Benchmark decontamination by BM25 and block-max WAND.

The test items are an inverted index: per word, postings of items with their BM25 share, cut in blocks of items with
the block's largest share. Shares are divided by the item's own full score, so that one threshold, a part of an item's
score, holds for items of any length. Every training text is cut in overlapping passages, long enough that any item lies
whole in one; each passage is a query that retrieves all items above the threshold.

Retrieval bounds first and scores later. Common words, whose shares together stay under ``COMMON`` for every item, can't
lift an item over the threshold alone, so only the postings of the others are read for a whole batch at once, block by
block, with the blocks' largest shares; passages where no block can reach the threshold end here. For those left, WAND
walks the postings, skips by pivots and block maxima, and scores what remains. A retrieved item counts when the passage
holds enough of the question's word triples and of the answer's.

The index is built from groups of at most ``GROUP_ITEMS`` items or ``GROUP_WORDS`` words, each sent to the executors on
its own, so that what is sent is bounded and a larger test set takes more passes. Counts of words, items and lengths cover
all items, so that scores are the same for any size of group.

Edge cases. Null and empty texts, and items without words: never contaminated, never matched. Items of one sentence: the
last three words are the answer. Very long texts: passages cover the whole, one piece of text in memory at a time. Repeated items
match as often; repeated rows have their own results. No rows or no items: nothing contaminated. Extra columns are not
read.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import read, saved
from attrloom.llm.hashing import Words, pieces

K1, B = 1.2, 0.75
THRESHOLD, COMMON = 0.6, 0.1
BLOCK = 2
GRAM = 3
QUESTION_LEAST, ANSWER_LEAST = 0.5, 0.5
GROUP_ITEMS, GROUP_WORDS = 50_000, 5_000_000
LEAST_STRIDE = 32


def letters() -> Words:
    """Words are runs of ASCII letters and digits and of other alphabets' bytes; punctuation parts them."""
    blank = np.ones(256, bool)
    for a, b in ((0x30, 0x3A), (0x41, 0x5B), (0x61, 0x7B), (0x80, 0x100)):
        blank[a:b] = False
    return Words(blank)


def _hashes(text: str, words: Words) -> list[int]:
    data = np.frombuffer(text.encode(), np.uint8)
    return words(data, np.zeros(1, np.int64))[0].tolist()


def question_and_answer(text: str) -> tuple[str, str]:
    """The last sentence or line is the answer; without one, there is only a question."""
    m = re.match(r"(.*[.?!\n])\s*(\S.*)$", text.strip(), re.S)
    return (m[1], m[2]) if m else (text, "")


class Index:
    def __init__(self, items: list[tuple[int, str]], corpus: tuple[int, float, dict[int, int]] | None = None) -> None:
        """``corpus``: how many items there are in all, their mean length, and how many have each word; else of ``items``."""
        words = letters()
        self.items, self.grams, docs = [], [], []
        for item, text in items:
            q, a = (_hashes(x, words) for x in question_and_answer(text or ""))
            if not (both := q + a):
                continue
            n_answer = len(a) or min(GRAM, len(both))
            grams = [tuple(both[i : i + GRAM]) for i in range(max(1, len(both) - GRAM + 1))]
            first = max(0, len(grams) - n_answer)
            self.items.append(item)
            self.grams.append((set(grams[:first]) or set(grams), set(grams[first:])))
            docs.append(both)
        self.longest = max(map(len, docs), default=1)
        n, mean, df = corpus or (len(docs), sum(map(len, docs)) / max(1, len(docs)), Counter(w for d in docs for w in set(d)))
        shares: dict[int, list[tuple[int, float]]] = {}
        for i, d in enumerate(docs):
            s = {w: math.log(1 + (n - df[w] + 0.5) / (df[w] + 0.5)) * tf * (K1 + 1) / (tf + K1 * (1 - B + B * len(d) / mean)) for w, tf in Counter(d).items()}
            full = sum(s.values())
            for w, x in s.items():
                shares.setdefault(w, []).append((i, x / full))
        self.vocabulary = np.array(sorted(shares), np.uint64)
        self.postings = [(np.array([i for i, _ in p]), np.array([x for _, x in p])) for p in (shares[int(w)] for w in self.vocabulary)]
        self.tops = [[(int(b), float(x[i // BLOCK == b].max())) for b in np.unique(i // BLOCK)] for i, x in self.postings]
        self.lists = [(i.tolist(), x.tolist(), dict(top), float(x.max())) for (i, x), top in zip(self.postings, self.tops, strict=True)]
        mass, self.common = np.zeros(len(docs)), np.zeros(len(shares), bool)
        for t in sorted(range(len(shares)), key=lambda t: -len(self.postings[t][0])):
            i, x = self.postings[t]
            if len(i) == 1 or (mass[i] + x).max() > COMMON:
                break
            mass[i] += x
            self.common[t] = True
        sizes = [0 if c else len(t) for t, c in zip(self.tops, self.common, strict=True)]
        self.at = np.concatenate(([0], np.cumsum(sizes))).astype(np.int64)
        rest = [b for t, c in zip(self.tops, self.common, strict=True) if not c for b in t]
        self.block = np.array([b for b, _ in rest], np.int64)
        self.top = np.array([x for _, x in rest])
        self.n_blocks = len(docs) // BLOCK + 1

    def wand(self, terms: list[int]) -> list[tuple[int, float]]:
        """All items whose share of score for these words reaches the threshold."""
        lists = [self.lists[t] for t in terms]
        order = sorted([ids[0], k, 0] for k, (ids, _, _, _) in enumerate(lists))  # next item, list, place in it
        need, out = THRESHOLD - 1e-9, []
        while order:
            bound, pivot = 0.0, -1
            for k, c in enumerate(order):
                bound += lists[c[1]][3]
                if bound >= need:
                    pivot = k
                    break
            if pivot < 0:
                break
            item = order[pivot][0]
            while pivot + 1 < len(order) and order[pivot + 1][0] == item:
                pivot += 1
            block, reach, target = item // BLOCK, 0.0, item
            for c in order[: pivot + 1]:
                reach += lists[c[1]][2].get(block, 0.0)
            if reach < need:  # no item of this block can reach it
                target = (block + 1) * BLOCK
                if pivot + 1 < len(order):
                    target = min(target, order[pivot + 1][0])
            elif order[0][0] == item:
                score = sum(lists[c[1]][1][c[2]] for c in order[: pivot + 1])
                if score >= need:
                    out.append((item, score))
                target = item + 1
            live = []
            for c in order[: pivot + 1]:
                ids = lists[c[1]][0]
                if c[0] < target:
                    c[2] = bisect_left(ids, target, c[2])
                    if c[2] >= len(ids):
                        continue
                    c[0] = ids[c[2]]
                live.append(c)
            order = sorted(live + order[pivot + 1 :])
        return out

    def passages(self, w: np.ndarray, owner: np.ndarray, n: int) -> Iterator[tuple[int, int, int]]:
        """``(text, from, to)`` of the passages that some item can reach, from bounds alone."""
        stride = max(LEAST_STRIDE, self.longest)
        first = np.searchsorted(owner, np.arange(n))
        last = np.searchsorted(owner, np.arange(n), "right")
        blocks = np.maximum(1, -(-(last - first) // stride))
        base = np.concatenate(([0], np.cumsum(blocks)))
        t = np.minimum(np.searchsorted(self.vocabulary, w), len(self.vocabulary) - 1)
        known = (self.vocabulary[t] == w) & ~self.common[t]
        t, of = t[known], owner[known]
        number = (np.flatnonzero(known) - first[of]) // stride
        here = base[of] + number
        end = number == blocks[of] - 1
        window = np.concatenate((here[~end | (number == 0)], here[number > 0] - 1))
        term = np.concatenate((t[~end | (number == 0)], t[number > 0]))
        pair = np.unique(window * len(self.vocabulary) + term)
        window, term = pair // len(self.vocabulary), pair % len(self.vocabulary)
        size = self.at[term + 1] - self.at[term]
        total = int(size.sum())
        if not total:
            return
        inside = np.arange(total) - np.repeat(np.cumsum(size) - size, size)
        entry = np.repeat(self.at[term], size) + inside
        key, inv = np.unique(np.repeat(window, size) * self.n_blocks + self.block[entry], return_inverse=True)
        reach = np.bincount(inv, self.top[entry])
        for win in np.unique(key[reach >= THRESHOLD - COMMON - 1e-9] // self.n_blocks).tolist():
            text = int(np.searchsorted(base, win, "right")) - 1
            a = int(first[text]) + (win - int(base[text])) * stride
            yield text, a, min(a + 2 * stride, int(last[text]))

    def verified(self, item: int, grams: set) -> bool:
        question, answer = self.grams[item]
        return len(question & grams) >= QUESTION_LEAST * len(question) and len(answer & grams) >= ANSWER_LEAST * len(answer)

    def matches(self, column: pa.Array, words: Words) -> Iterator[tuple[int, int, float]]:
        """``(row, item id, score)`` for all verified items of all rows."""
        if not self.items:
            return
        for a, b, data, starts in pieces(column):
            w, owner = words(data, starts)
            if not len(w):
                continue
            for text, x, y in self.passages(w, owner, b - a):
                run = w[x:y]
                t = np.unique(np.minimum(np.searchsorted(self.vocabulary, run), len(self.vocabulary) - 1))
                found = self.wand(t[np.isin(self.vocabulary[t], run)].tolist())
                if found:
                    h = run.tolist()
                    grams = {tuple(h[i : i + GRAM]) for i in range(max(1, len(h) - GRAM + 1))}
                    yield from ((a + text, self.items[item], score) for item, score in found if self.verified(item, grams))


PASSED = "doc_id long, text string, item_ids array<long>, best_score double"


def _matched(index: Index):
    """One pass: the matches so far and this index's."""

    def run(batches):
        words = letters()
        for batch in batches:
            ids, best = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            for row, item, score in index.matches(batch.column(1), words):
                if item not in ids[row]:
                    ids[row].append(item)
                best[row] = max(best[row], score)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.list_(pa.int64())), pa.array(best, pa.float64())], names=batch.schema.names)

    return run


def _item_words(batches):
    """Distinct words of each item; a null word has the item's length."""
    words = letters()
    for batch in batches:
        for text in batch.column(0).to_pylist():
            if h := [x for part in question_and_answer(text) for x in _hashes(part, words)]:
                own = np.unique(np.array(h, np.uint64)).view(np.int64)
                yield pa.RecordBatch.from_pydict({"h": pa.array([None, *own.tolist()], pa.int64()), "n": pa.array([len(h), *[1] * len(own)], pa.int64())})


def indexes(items: DataFrame) -> Iterator[Index]:
    """Indexes of groups of the test items, each group of bounded size."""
    items = items.where("text is not null")

    def groups() -> Iterator[list[tuple[int, str]]]:
        group, n = [], 0
        for r in items.orderBy("item_id", "text").toLocalIterator():
            group.append((r["item_id"], r["text"]))
            n += len(r["text"].split())
            if len(group) >= GROUP_ITEMS or n >= GROUP_WORDS:
                yield group
                group, n = [], 0
        if group:
            yield group

    several = groups()
    first, second = next(several, None), next(several, None)
    if second is None:
        if first is not None:
            yield Index(first)
        return
    counts = saved(items.select("text").mapInArrow(_item_words, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"), F.count("*").alias("items")))
    total = counts.where("h is null").first()
    for group in chain((first, second), several):
        vocabulary = {x for _, t in group for part in question_and_answer(t) for x in _hashes(part, letters())}
        asked = items.sparkSession.createDataFrame(pd.DataFrame({"h": np.array(sorted(vocabulary), np.uint64).view(np.int64)}), "h long")
        df = {r["h"] & (1 << 64) - 1: r["n"] for r in counts.join(asked, "h").toLocalIterator()}
        yield Index(group, (total["items"], total["n"] / total["items"], df) if total else None)


def matched(docs: DataFrame, items: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """A row for each row of ``docs``, with the items it holds."""
    none = F.array().cast("array<long>")
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"), none.alias("item_ids"), F.lit(0.0).alias("best_score"))
    for index in indexes(items.select("item_id", "text")):
        rows = rows.mapInArrow(_matched(index), PASSED)
    n = F.size("item_ids").cast("long")
    return rows.select("doc_id", (n > 0).alias("contaminated"), n.alias("n_items"), F.sort_array("item_ids").alias("item_ids"), "best_score")


def clean_documents(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The documents without those that hold an item, with their own columns."""
    kept = [f"`{c}`" for c in docs.columns]
    row = docs.select(F.struct(*kept).alias("row"), F.col("text"), F.array().cast("array<long>").alias("item_ids"), F.lit(0.0).alias("best_score"))
    shape = f"row {row.schema['row'].dataType.simpleString()}, text string, item_ids array<long>, best_score double"
    for index in indexes(items.select("item_id", "text")):
        row = row.mapInArrow(_matched(index), shape)
    return row.where(F.size("item_ids") == 0).select("row.*")


def query(spark, sf_dir: str) -> DataFrame:
    return matched(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
