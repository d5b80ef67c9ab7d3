"""Benchmark decontamination: a BM25 inverted index of test items, every training passage as a query, block-max WAND.

Items are indexed with weights that are shares of the item's own score, so one threshold holds for items of any length.
Passages are windows of twice the longest item, half overlapping: an item's copy lies whole in one of them. Items of like length
stand together in blocks; a term's postings are runs, one a block, with the run's largest weight. A passage's terms are put
in order of their largest weight, and those before the pivot, which together cannot reach the threshold, bring up no block. A block
that the others bring up is opened only if the largest weights of all the passage's terms in it reach the threshold; items
that do reach it are verified by the share of their word shingles that the passage has, question and answer
apart.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_texts, ship

K1, B = 1.2, 0.75
REACH = 0.5  # share of an item's own BM25 score that retrieves it
OVERLAP = 0.8  # share of an item's shingles that convicts
PART_OVERLAP = 0.5  # and of its question's and its answer's
WIDTH = 5
BLOCK = 4  # items of a block
#: Share of the threshold that the terms before the pivot of a cell stay under; half at most (see Matcher._pivot).
PIVOT = 0.125
#: Items of one broadcast index; larger benchmarks are taken in several passes.
ITEMS = 20_000
#: Sums of cells by blocks, and postings, that a worker holds at once.
SUMS = 2_000_000
CACHE_WORDS = 300_000
WORD = re.compile(r"[^\W_]+")


def words(text: str) -> list[str]:
    return [w for c in text.split() for w in WORD.findall(c.lower())]


def question_and_answer(text: str) -> tuple[list[str], list[str]]:
    """Words before and in the last sentence; an item of one sentence is cut in half."""
    parts = [p for p in (words(p) for p in re.split(r"(?<=[.?!])\s+|\n", text)) if p]
    if len(parts) < 2:
        every = words(text)
        return every[: (len(every) + 1) // 2], every[(len(every) + 1) // 2 :]
    return [w for p in parts[:-1] for w in p], parts[-1]


def grams(ids: list[int], width: int = WIDTH) -> list[tuple[int, ...]]:
    """Runs of `width` ids; the whole if it is shorter; none of nothing."""
    return [tuple(ids[k : k + width]) for k in range(max(1, len(ids) - width + 1))] if ids else []


@dataclass
class Items:
    """Items of a benchmark with words."""

    ids: list[int]
    texts: list[str]


class Index:
    def __init__(self, items: Items):
        own = [words(t) for t in items.texts]
        order = [k for k in range(len(own)) if own[k]]
        self.ids = [items.ids[k] for k in order]
        own = [own[k] for k in order]
        self.vocabulary = {w: k for k, w in enumerate(sorted({w for o in own for w in o}))}
        self.longest = max(map(len, own), default=1)
        coded = [[self.vocabulary[w] for w in o] for o in own]
        n, mean = len(coded), sum(map(len, coded)) / max(1, len(coded))
        df = np.zeros(len(self.vocabulary))
        for c in coded:
            df[list(set(c))] += 1
        idf = np.log(1 + (n - df + 0.5) / (df + 0.5))
        self.weights: list[dict[int, float]] = []
        for c in coded:
            t, tf = np.unique(c, return_counts=True)
            w = idf[t] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * len(c) / mean))
            self.weights.append(dict(zip(t.tolist(), (w / w.sum()).tolist(), strict=True)))
        self.place(np.argsort([len(c) for c in coded], kind="stable"))
        self.shingles = [set(grams(c)) for c in coded]
        self.parts = []
        for k in order:
            q, a = ([self.vocabulary[w] for w in p] for p in question_and_answer(items.texts[k]))
            self.parts.append((set(grams(q)), set(grams(a))))

    def place(self, layout: np.ndarray) -> None:
        """Postings by term and place in the layout: `item` is the item's number, `weight` its weight, a little more than exact.

        Run r has the postings runs[r] to runs[r + 1] - 1 of one term in one block; the runs of term t are starts[t] to
        starts[t + 1] - 1, and `names`, ascending, number them by term and block.
        """
        self.layout, self.blocks = layout, max(1, -(-len(layout) // BLOCK))
        term = np.array([t for k in layout for t in self.weights[k]], np.int64)
        at = np.repeat(np.arange(len(layout)), [len(self.weights[k]) for k in layout])
        value = np.array([w for k in layout for w in self.weights[k].values()]) * 1.000001
        order = np.lexsort((at, term))
        term, self.at, self.weight = term[order], at[order], value[order]
        name = term * self.blocks + self.at // BLOCK
        first = np.flatnonzero(np.diff(name, prepend=-1))
        self.names, self.runs = name[first], np.append(first, len(name))
        self.block = self.names % self.blocks
        self.most = np.maximum.reduceat(self.weight, first) if len(first) else np.zeros(0)
        self.starts = np.searchsorted(self.names, np.arange(len(self.vocabulary) + 1) * self.blocks)
        self.largest = np.maximum.reduceat(self.most, self.starts[:-1]) if len(first) else np.zeros(0)


def expand(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... size[0] of them, then the same from start[1] on, and so forth."""
    ends = np.cumsum(size)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - size), size)


def portions(sizes: np.ndarray, limit: int):
    """(first, last) of consecutive pieces whose sizes add up to about `limit`, a larger one by itself."""
    cuts = np.flatnonzero(np.diff((np.cumsum(sizes) - sizes) // max(1, limit))) + 1
    edges = [0, *cuts.tolist(), len(sizes)]
    yield from zip(edges[:-1], edges[1:], strict=True)


class Chunks(dict):
    """The term of each white-space-free chunk; of chunks with no word or several, -2 - their place in `several`."""

    def __init__(self, vocabulary: dict[str, int]):
        super().__init__()
        self.vocabulary, self.several, self.places = vocabulary, [], {}

    def __missing__(self, chunk: str) -> int:
        get = self.vocabulary.get
        if chunk.isalpha():
            found = get(chunk.lower(), -1)
        elif chunk[-1] in ".," and chunk[:-1].isalpha():
            found = get(chunk[:-1].lower(), -1)
        else:
            own = tuple([get(w, -1) for w in WORD.findall(chunk.lower())])
            if len(own) == 1:
                found = own[0]
            else:
                if own not in self.places:
                    self.places[own] = len(self.several)
                    self.several.append(own)
                found = -2 - self.places[own]
        self[chunk] = found
        return found

    def clear(self) -> None:
        super().clear()
        self.several.clear(), self.places.clear()


class Matcher:
    def __init__(self, index: Index):
        self.index = index
        self.known = Chunks(index.vocabulary)
        self.opened = self.possible = 0  # blocks opened, and all blocks of all passages, for measuring

    def _coded(self, text: str) -> list[int]:
        """Term of each word of a text, -1 for words that no item has."""
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
        ids = list(map(self.known.__getitem__, text.split()))
        if ids and min(ids) < -1:
            several = self.known.several
            return [i for k in ids for i in (several[-2 - k] if k < -1 else (k,))]
        return ids

    def match(self, texts: list[str]) -> list[dict[int, tuple]]:
        """For each text, its items: item's place to (score, overlap, question's, answer's, first word of the passage)."""
        out: list[dict[int, tuple]] = [{} for _ in texts]
        if not self.index.ids:
            return out
        coded = [self._coded(t) for t in texts]
        half, size = self.index.longest, len(self.index.vocabulary)
        lengths = np.fromiter(map(len, coded), np.int64, len(coded))
        cells = -(-lengths // half)  # windows are a cell and the next
        first_cell = np.cumsum(cells) - cells
        flat = np.concatenate([np.array(c, np.int64) for c in coded])
        begin = np.repeat(np.cumsum(lengths) - lengths, lengths)
        cell = np.repeat(first_cell, lengths) + (np.arange(len(flat)) - begin) // half
        there = flat >= 0
        pairs = np.unique(cell[there] * size + flat[there])
        if not len(pairs):
            return out
        cell, term = np.divmod(pairs, size)
        total = int(cells.sum())
        owner = np.repeat(np.arange(len(texts)), cells)
        last = np.zeros(total, bool)  # a text's last cell is a passage by itself
        last[(first_cell + cells - 1)[cells > 0]] = True
        edge = np.searchsorted(cell, np.arange(total + 1))  # where each cell's terms begin
        essential, weak = self._pivot(cell, term, total)
        # terms that the cell before has as well: they count once in the passage of both
        held = np.zeros(len(pairs), bool)
        before = np.flatnonzero((cell > 0) & ~last[np.maximum(cell, 1) - 1])
        at = np.searchsorted(pairs, pairs[before] - size)
        held[before] = pairs[np.minimum(at, len(pairs) - 1)] == pairs[before] - size
        self.possible += total * self.index.blocks
        step = max(2, SUMS // self.index.blocks)
        for a in range(0, total, step - 1):  # the last cell of a step is the first of the next
            z = min(total, a + step)
            if z - a < 2 and a > 0:
                break
            passage, block = self._reached(cell, term, essential, weak, edge, last, a, z)
            for here, k in self._scored(passage, block, term, edge, last, held):
                doc = int(owner[here])
                word = (here - int(first_cell[doc])) * half
                self._verify(coded[doc][word : word + 2 * half], word, k, out[doc])
        return out

    def _pivot(self, cell: np.ndarray, term: np.ndarray, total: int) -> tuple[np.ndarray, np.ndarray]:
        """(which terms of the cells are essential, what the others of each cell can add up to at most).

        An item that reaches the threshold in a passage has half of it from one of the passage's two cells, and there
        from terms beyond the pivot: those before it add up to less than PIVOT of the threshold, which is half of it at most.
        """
        largest = self.index.largest[term]
        order = np.lexsort((largest, cell))
        sums = np.cumsum(largest[order])
        first = np.searchsorted(cell[order], cell[order])
        within = sums - (sums[first] - largest[order][first])
        before = np.zeros(len(cell), bool)
        before[order] = within < REACH * PIVOT * (1 - 1e-9)
        return ~before, np.bincount(cell[before], largest[before], total)

    def _reached(self, cell, term, essential, weak, edge, last, a: int, z: int) -> tuple[np.ndarray, np.ndarray]:
        """(passage, block) where the largest weights can reach the threshold, of the passages from cell `a` to `z` - 1.

        The passage of cell z - 1, unless it is a text's last, is left to the next step, which has the cell after it.
        """
        index = self.index
        own = np.arange(edge[a], edge[z])
        own = own[essential[own]]
        runs = index.starts[term[own] + 1] - index.starts[term[own]]
        sums = np.zeros((z - a) * index.blocks)
        for p, q in portions(runs, SUMS):
            at = expand(index.starts[term[own[p:q]]], runs[p:q])
            sums += np.bincount(np.repeat(cell[own[p:q]] - a, runs[p:q]) * index.blocks + index.block[at], index.most[at], len(sums))
        sums = sums.reshape(z - a, index.blocks)
        follows = ~last[a:z, None]
        follows[-1] = False
        reach = sums + weak[a:z, None]
        brought = sums > 0
        reach[:-1] += np.where(follows[:-1], reach[1:], 0.0)
        brought[:-1] |= follows[:-1] & (sums[1:] > 0)
        able = brought & (reach >= REACH)
        if not last[z - 1]:
            able[-1] = False
        passage, block = np.nonzero(able)
        return passage + a, block

    def _scored(self, passage: np.ndarray, block: np.ndarray, term: np.ndarray, edge: np.ndarray, last: np.ndarray, held: np.ndarray):
        """(passage, item) whose scores reach the threshold, of the blocks whose largest weights do."""
        index = self.index
        start = edge[passage]
        many = edge[np.where(last[passage], passage + 1, passage + 2)] - start
        for p, q in portions(many, SUMS // 4):
            which = np.repeat(np.arange(p, q), many[p:q])
            at = expand(start[p:q], many[p:q])
            once = ~held[at] | (at < edge[passage + 1][which])
            which, at = which[once], at[once]
            name = term[at] * index.blocks + block[which]
            run = np.searchsorted(index.names, name)
            there = index.names[np.minimum(run, len(index.names) - 1)] == name
            which, run = which[there], run[there]
            able = np.bincount(which - p, index.most[run], q - p) >= REACH
            self.opened += int(able.sum())
            keep = able[which - p]
            which, run = which[keep], run[keep]
            size = index.runs[run + 1] - index.runs[run]
            posts = expand(index.runs[run], size)
            slot = (np.repeat(which, size) - p) * BLOCK + index.at[posts] % BLOCK
            scores = np.bincount(slot, index.weight[posts], (q - p) * BLOCK)
            for i in np.flatnonzero(scores >= REACH).tolist():
                one = p + i // BLOCK
                yield int(passage[one]), int(index.layout[int(block[one]) * BLOCK + i % BLOCK])

    def _verify(self, window: list[int], at: int, k: int, found: dict[int, tuple]) -> None:
        terms = set(window)
        score = sum(w for t, w in self.index.weights[k].items() if t in terms)
        if score < REACH:
            return
        share = lambda part: sum(g in there for g in part) / len(part) if part else 1.0
        sizes = {len(g) for part in (self.index.shingles[k], *self.index.parts[k]) for g in part}
        there = {tuple(window[i : i + w]) for w in sizes for i in range(len(window) - w + 1)}
        overlap = share(self.index.shingles[k])
        question, answer = (share(p) for p in self.index.parts[k])
        if overlap >= OVERLAP and min(question, answer) >= PART_OVERLAP and overlap > found.get(k, (0, 0))[1]:
            found[k] = (score, overlap, question, answer, at)


def item_indexes(benchmark: DataFrame):
    """Indexes of about ITEMS items each, one after another. Items without a word are left out; of items with one item_id each counts."""
    rows = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), "text").where(F.col("text").isNotNull())
    passes = max(1, -(-rows.count() // ITEMS))
    for k in range(passes):
        part = rows.where(F.pmod(F.xxhash64("text", "item_id"), F.lit(passes)) == k) if passes > 1 else rows
        got = part.orderBy("item_id", "text").collect()
        yield Index(Items([r["item_id"] for r in got], [r["text"] for r in got]))


def matches(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, score, overlap, question_overlap, answer_overlap and passage of each item that a text holds.

    score is the share of the item's own BM25 score, passage the first word of the window with the largest
    overlap. Whole texts are searched; null and empty texts hold nothing; repeated rows give repeated rows; an empty
    table or benchmark gives none; other columns are not read.
    """
    spark = docs.sparkSession
    ship(spark)
    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text"))
    out = None
    for index in item_indexes(benchmark):
        shared = spark.sparkContext.broadcast(index)

        def make(shared=shared):
            matcher = Matcher(shared.value)
            ids = shared.value.ids

            def handle(part):
                got = matcher.match([t or "" for t in part["text"]])
                rows = [(d, ids[k], *v) for d, found in zip(part["doc_id"], got, strict=True) for k, v in found.items()]
                names = ("doc_id", "item_id", "score", "overlap", "question_overlap", "answer_overlap", "passage")
                return {n: [r[i] for r in rows] for i, n in enumerate(names)}

            return handle

        one = map_texts(source, make, "doc_id bigint, item_id bigint, score double, overlap double, question_overlap double, answer_overlap double, passage bigint")
        out = one if out is None else out.unionByName(one)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of `docs`, all columns, whose text holds no item of the benchmark. Decided by the row's own text."""
    spark = docs.sparkSession
    ship(spark)
    at, schema = docs.columns.index("text"), docs.schema
    for index in item_indexes(benchmark):
        shared = spark.sparkContext.broadcast(index)

        def work(batches, shared=shared):
            import pyarrow as pa

            from .common import runs

            matcher = Matcher(shared.value)
            for batch in batches:
                texts = [t or "" for t in batch.column(at).to_pylist()]
                keep = []
                for a, b in runs(texts):
                    keep += [not found for found in matcher.match(texts[a:b])]
                yield batch.filter(pa.array(keep, pa.bool_()))

        docs = docs.mapInArrow(work, schema)
    return docs
