"""Toxicity by nearest labelled examples: exact TF-IDF cosine by a block-max inverted index, distance-weighted votes.

Terms are words and word beginnings. Examples of both labels and texts are unit TF-IDF vectors over all terms that are not too rare
among the examples, nor stop words; a term's weight grows with how surely it goes with the label. Examples are laid out in blocks; a term's postings carry the largest weight of each
block, blocks are opened by falling upper bound, and the search ends when no unopened block can reach the k-th
cosine. The nearest examples vote with weights that fall with distance, next to a prior, so scores stay calibrated where little
speaks for a text. The voters are the evidence.
"""

from __future__ import annotations

import re
from array import array

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest, xxh3_128_digest

from .common import map_texts, materialize, runs, ship
from .langid import held_out

#: Bound on the labelled rows that are learned from: those with the smallest hash of doc_id. All rows of smaller tables.
MAX_EXAMPLES = 3_000
NEIGHBOURS = 15
THRESHOLD = 0.3
BEGINNINGS = (3, 4, 5, 7)
BLOCK = 128
FIRST_BLOCKS = 4  # blocks that a search opens at first, to learn how far the others must reach
MIN_EXAMPLES = 4  # examples that must have a term
COMMON, COMMON_SHARE = 100, 0.03  # terms of more examples than this number and this share are stop words, unless they speak for the label
Z = 2.0  # standard errors of the lower confidence limit of a term's share of the label
LIGHT = 0.1  # weight of a term that does not speak for the label, against one that surely does
PRIOR_WEIGHT = 0.35
STOP, UNKNOWN = -1, -2  # places of stop words and of unknown terms
CACHE_WORDS = 200_000
NO_LETTERS = re.compile(r"[\W\d_]+")


def word_terms(chunk: str) -> tuple[str, ...]:
    """Terms of one white-space-free chunk: the beginnings of its letters in lower case (marked by a star), shortest first, and all of them."""
    word = bare(chunk)
    return (*[word[:n] + "*" for n in BEGINNINGS if len(word) > n], word) if word else ()


def bare(chunk: str) -> str:
    if not chunk.isalpha():
        chunk = chunk[:-1] if chunk[:-1].isalpha() and not chunk[-1].isalnum() else NO_LETTERS.sub("", chunk)
    return chunk.lower()


def term_number(term: str) -> int:
    """The 64-bit name of a term."""
    return xxh3_64_intdigest(term.encode("utf-8", "surrogatepass"))


def term_weights(there: np.ndarray, hits: np.ndarray, total: int, marked: int) -> tuple[np.ndarray, np.ndarray]:
    """(strength, weight) of terms in `there` of `total` examples, `hits` of them with the label, as `marked` of all are.

    Strength is the lower end of Wilson's interval for the term's share of the label, as a share of the way from the base
    rate to 1; the weight is the term's idf, LIGHT of it without strength.
    """
    if not total:
        return np.zeros(len(there)), np.zeros(len(there))
    p, z2 = hits / there, Z * Z
    low = (p + z2 / (2 * there) - Z * np.sqrt(p * (1 - p) / there + z2 / (4 * there**2))) / (1 + z2 / there)
    base = marked / total
    strength = np.clip((low - base) / (1 - base), 0, 1) if base < 1 else np.zeros(len(there))
    return strength, np.log(1 + total / there) * (LIGHT + (1 - LIGHT) * strength**2)


def expand(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... size[0] of them, then the same from start[1] on, and so forth."""
    ends = np.cumsum(size)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - size), size)


class Index:
    """Labelled examples as unit vectors, in postings by term, block and example, with each block's largest weight.

    `terms` are the terms' names, ascending; `weight` and `strength` are theirs. An example is named by its place in `ids` and `labels`.
    """

    def __init__(self, terms: np.ndarray, weight: np.ndarray, strength: np.ndarray, vectors: tuple[np.ndarray, np.ndarray, np.ndarray], labels: np.ndarray, ids: np.ndarray, prior: float | None = None, stop: np.ndarray | None = None):
        """vectors: the place of the example, the term and the count of each of their terms, by example. `stop` names what is no term."""
        self.terms, self.weight, self.strength = terms, weight, strength
        self.stop = np.zeros(0, np.uint64) if stop is None else stop
        place, term, counts = vectors
        values = (1 + np.log(counts)) * weight[term]
        sizes = np.sqrt(np.bincount(place, values**2, len(ids)))
        values /= np.where(sizes > 0, sizes, 1)[place]
        spoken = np.zeros(len(ids), bool)
        spoken[place[strength[term] >= 0.5]] = True
        if prior is None:  # of examples in which no term speaks for the label
            rate = float(labels.mean()) if len(labels) else 0.0
            prior = (float(labels[~spoken].sum()) + rate) / (int((~spoken).sum()) + 1)
        self.prior = prior
        # layout: examples with the same strongest, else most common term stand together
        there = np.bincount(term, minlength=len(terms))
        by_use = np.lexsort((there[term], strength[term], place))
        last = np.flatnonzero(np.diff(place[by_use], append=-1))
        key = np.full(len(ids), -1)
        key[place[by_use[last]]] = term[by_use[last]]
        layout = np.lexsort((ids, key))
        self.labels, self.ids = labels[layout], ids[layout]
        moved = np.empty(len(ids), np.int32)
        moved[layout] = np.arange(len(ids), dtype=np.int32)
        where = moved[place]
        order = np.lexsort((where, term))
        self.where, self.values, term = where[order], values[order], term[order]
        new = np.flatnonzero((np.diff(term, prepend=-1) != 0) | (np.diff(self.where // BLOCK, prepend=-1) != 0))
        self.runs = np.append(new, len(term)).astype(np.int64)  # where the postings of each (term, block) begin
        self.block = (self.where[new] // BLOCK).astype(np.int32)
        self.most = np.maximum.reduceat(self.values, new) if len(new) else np.zeros(0)
        self.starts = np.searchsorted(term[new], np.arange(len(terms) + 1)).astype(np.int64)  # the runs of each term
        self.blocks = -(-len(ids) // BLOCK)
        self.opened = 0  # blocks that searches have opened, for measuring

    def unit(self, term: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Weights of length 1 of a text's terms."""
        raw = (1 + np.log(counts)) * self.weight[term]
        return raw / np.sqrt((raw * raw).sum()) if len(raw) else raw

    def nearest(self, term: np.ndarray, value: np.ndarray, k: int = NEIGHBOURS) -> list[tuple[float, int]]:
        """The `k` examples with the largest cosine above 0, largest first, ties by place: exact, over all examples."""
        runs = self.starts[term + 1] - self.starts[term]
        at = expand(self.starts[term], runs)
        if not len(at):
            return []
        block, each = self.block[at], np.repeat(value, runs)
        bounds = np.bincount(block, self.most[at] * each, self.blocks)
        order = np.argsort(-bounds, kind="stable")[: np.count_nonzero(bounds)]
        near, cosine = self._open(order[:FIRST_BLOCKS], at, block, each, k)
        kth = np.partition(cosine, -k)[-k] if len(cosine) >= k else 0.0
        rest = order[FIRST_BLOCKS:]
        rest = rest[bounds[rest] * (1 + 1e-9) + 1e-11 >= kth]
        if len(rest):
            more, also = self._open(rest, at, block, each, k)
            near, cosine = np.concatenate([near, more]), np.concatenate([cosine, also])
        cosine = np.round(cosine, 9)
        return [(float(cosine[i]), int(near[i])) for i in np.lexsort((near, -cosine))[:k] if cosine[i] > 0]

    def _open(self, chosen: np.ndarray, at: np.ndarray, block: np.ndarray, each: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(examples, cosines) of the nearest `k` in the chosen blocks, and of all as near as the last of them."""
        self.opened += len(chosen)
        mark = np.zeros(self.blocks, bool)
        mark[chosen] = True
        inside = np.flatnonzero(mark[block])
        first = self.runs[at[inside]]
        size = self.runs[at[inside] + 1] - first
        posts = expand(first, size)
        sums = np.bincount(self.where[posts], self.values[posts] * np.repeat(each[inside], size), len(self.ids))
        near = np.flatnonzero(sums)
        if len(near) > k:  # equal cosines may differ by rounding: all within it stay
            near = near[sums[near] >= np.partition(sums[near], -k)[-k] - 1e-11]
        return near, sums[near]

    def vote(self, near: list[tuple[float, int]]) -> float:
        """Share of the label among the voters, each with the square of its cosine, and the prior."""
        weight = sum(s * s for s, _ in near)
        return (sum(s * s for s, e in near if self.labels[e]) + PRIOR_WEIGHT * self.prior) / (weight + PRIOR_WEIGHT)


class Chunks(dict):
    """The number of each white-space-free chunk; its terms are `terms[starts[n] : starts[n + 1]]`: places among the
    `known` names, of those that are there, or, without any, names. `stop` words are known and count for nothing."""

    def __init__(self, known: np.ndarray | None = None, stop: np.ndarray | None = None):
        super().__init__()
        self.known, self.size = None, 0
        if known is not None:
            self.known, self.size = {name: k for k, name in enumerate(known.tolist())}, len(known)
            self.known.update(dict.fromkeys(stop.tolist(), STOP))
        self.clear()

    def clear(self) -> None:
        super().clear()
        self.terms, self.starts = array("Q"), array("q", [0])
        self.places: dict[str, int] = {}  # of terms that were asked for; UNKNOWN of those that are not known

    def __missing__(self, chunk: str) -> int:
        if self.known is None:
            self.terms.extend(map(term_number, word_terms(chunk)))
        elif word := bare(chunk):
            place, size = 0, len(word)
            for n in BEGINNINGS:
                if n >= size or place == UNKNOWN:
                    break
                place = self._place(word[:n] + "*")
            # no example has an unknown beginning often enough, so none has what begins with it
            if place != UNKNOWN:
                self._place(word)
        self[chunk] = number = len(self.starts) - 1
        self.starts.append(len(self.terms))
        return number

    def _place(self, term: str) -> int:
        place = self.places.get(term)
        if place is None:
            place = self.places[term] = self.known.get(term_number(term), UNKNOWN)
        if place >= 0:
            self.terms.append(place)
        return place

    def counted(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, term, count) of the terms of each text, by text and term."""
        if len(self) > CACHE_WORDS:
            self.clear()
        parts = [np.fromiter(map(self.__getitem__, text.split()), np.int64) for text in texts]
        chunk = np.concatenate(parts) if parts else np.zeros(0, np.int64)
        text = np.repeat(np.arange(len(texts)), list(map(len, parts)))
        starts = np.array(self.starts)
        size = starts[chunk + 1] - starts[chunk]
        term, text = np.array(self.terms, np.uint64)[expand(starts[chunk], size)], np.repeat(text, size)
        if self.known is None:
            order = np.lexsort((term, text))
            term, text = term[order], text[order]
            new = np.flatnonzero((np.diff(text, prepend=-1) != 0) | (np.diff(term, prepend=term[:1]) != 0))
            return text[new], term[new], np.diff(new, append=len(term))
        keys, counts = np.unique(text * (self.size + 1) + term.astype(np.int64), return_counts=True)
        return *np.divmod(keys, self.size + 1), counts


class Scorer:
    """Scores texts against an index, remembering chunks and scores."""

    def __init__(self, index: Index):
        self.index, self.chunks = index, Chunks(index.terms, index.stop)
        self.seen: dict[bytes, tuple[float, str]] = {}

    def score(self, texts: list[str]) -> list[tuple[float, str]]:
        """(score, evidence: doc_id:label:cosine of the three nearest examples) of each text."""
        if len(self.seen) > CACHE_WORDS:
            self.seen.clear()
        names = [xxh3_128_digest(t.encode("utf-8", "surrogatepass")) for t in texts]
        new = {n: t for n, t in zip(names, texts, strict=True) if n not in self.seen}
        index = self.index
        text, term, counts = self.chunks.counted(list(new.values()))
        ends = np.searchsorted(text, np.arange(len(new) + 1))
        for name, a, b in zip(new, ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            near = index.nearest(term[a:b], index.unit(term[a:b], counts[a:b]))
            self.seen[name] = (index.vote(near), ",".join(f"{index.ids[e]}:{index.labels[e]}:{s:.3f}" for s, e in near[:3]))
        return [self.seen[n] for n in names]


def term_counts(examples: DataFrame) -> DataFrame:
    """(term, n, hits): examples that have the term, and those of them with the label; terms by name. Tasks sum runs of texts before they send."""

    def work(batches):
        import pyarrow as pa

        chunks = Chunks()
        for batch in batches:
            texts, labels = batch.column(0).to_pylist(), batch.column(1).to_numpy(zero_copy_only=False)
            for a, b in runs(texts):
                text, term, _ = chunks.counted(texts[a:b])
                names, at = np.unique(term, return_inverse=True)
                hits = np.bincount(at, labels[a:b][text], len(names)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(names.view(np.int64)), pa.array(np.bincount(at, minlength=len(names))), pa.array(hits)], names=["term", "n", "hits"])

    return examples.select("text", "label").mapInArrow(work, "term bigint, n bigint, hits bigint").groupBy("term").agg(F.sum("n").alias("n"), F.sum("hits").alias("hits"))


def term_vectors(examples: DataFrame, terms: np.ndarray, stop: np.ndarray) -> DataFrame:
    """(doc_id, label, terms, counts) of every example; terms by place in `terms`."""
    shared = examples.sparkSession.sparkContext.broadcast((terms, stop))

    def work(batches):
        import pyarrow as pa

        chunks = Chunks(*shared.value)
        kinds = (pa.int64(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.int32()))
        for batch in batches:
            vectors = [chunks.counted([t])[1:] for t in batch.column(0).to_pylist()]
            columns = (batch.column(2).to_pylist(), batch.column(1).to_pylist(), [v[0].astype(np.int32) for v in vectors], [v[1].astype(np.int32) for v in vectors])
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)], names=["doc_id", "label", "terms", "counts"])

    return examples.select("text", "label", "doc_id").mapInArrow(work, "doc_id bigint, label int, terms array<int>, counts array<int>")


def learn(docs: DataFrame, labels: DataFrame, label: str = "toxic", limit: int = MAX_EXAMPLES) -> Index:
    """An index of the labelled rows of `docs`, of at most `limit` labelled doc_ids, smallest hash of doc_id first.

    Examples of both labels are indexed over all terms that MIN_EXAMPLES of them have, stop words apart (those of more than COMMON and
    COMMON_SHARE of them, unless they speak for the label); terms are counted on the cluster. The driver gets the kept terms and one vector per example, both bounded by `limit`.
    Rows without text or label, and labels other than 0 and 1, are left out; of several labels of one doc_id
    the largest counts, of several texts the first in order.
    """
    import pyarrow.compute as pc

    ship(docs.sparkSession)
    own = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("bigint").alias("doc_id")).agg(F.max(F.col(label)).cast("int").alias("label"))
    chosen = own.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").where(F.col("text").isNotNull()).join(F.broadcast(chosen), "doc_id")
    examples = materialize(texts.groupBy("doc_id").agg(F.max("label").alias("label"), F.min("text").alias("text")), "examples")
    total, marked = examples.agg(F.count("*"), F.coalesce(F.sum("label"), F.lit(0))).first()
    counted = term_counts(examples).where(F.col("n") >= MIN_EXAMPLES).toArrow()
    terms = counted["term"].to_numpy().view(np.uint64)
    order = np.argsort(terms)
    there, hits = (counted[c].to_numpy().astype(float)[order] for c in ("n", "hits"))
    strength, weight = term_weights(there, hits, total, marked)
    kept = (there <= max(COMMON, int(COMMON_SHARE * total))) | (strength > 0)
    stop, terms, strength, weight = terms[order][~kept], terms[order][kept], strength[kept], weight[kept]
    table = term_vectors(examples, terms, stop).toArrow().sort_by("doc_id").combine_chunks()
    sizes = pc.list_value_length(table["terms"]).to_numpy()
    place = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
    term, counts = (pc.list_flatten(table[c]).to_numpy() for c in ("terms", "counts"))
    return Index(terms, weight, strength, (place, term, counts), table["label"].to_numpy().astype(np.int64), table["doc_id"].to_numpy(), stop=stop)


def score(docs: DataFrame, index: Index) -> DataFrame:
    """doc_id, score (0 to 1), predicted (1 from the threshold on) and evidence of every whole text.

    Null and empty texts get the prior; equal texts equal scores; with nothing learned all scores are 0; an empty table gives
    an empty one; other columns are not read.
    """
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def make():
        scorer = Scorer(shared.value)

        def handle(part):
            got = scorer.score([t or "" for t in part["text"]])
            return {"doc_id": part["doc_id"], "score": [g[0] for g in got], "predicted": [int(g[0] >= THRESHOLD) for g in got], "evidence": [g[1] for g in got]}

        return handle

    return map_texts(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text")), make, "doc_id bigint, score double, predicted int, evidence string")


def score_held_out(docs: DataFrame, labels: DataFrame, divisor: int = 4, rest: int = 2) -> DataFrame:
    """Learns from the labelled rows whose crc32(doc_id) mod `divisor` is not `rest`, and scores all rows."""
    index = learn(docs, labels.where(~held_out(divisor, rest)))
    return score(docs, index).select("doc_id", F.coalesce(held_out(divisor, rest), F.lit(False)).alias("held_out"), "score", "predicted", "evidence")


def reject(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of `docs`, all columns, whose text is not predicted toxic; learned from every labelled row.

    Decisions are by text: a row goes if and only if its own text is rejected, null doc_ids and repeated doc_ids included.
    """
    ship(docs.sparkSession)
    index = learn(docs, labels)
    shared = docs.sparkSession.sparkContext.broadcast(index)
    schema = docs.schema
    at = docs.columns.index("text")

    def work(batches):
        import pyarrow as pa

        scorer = Scorer(shared.value)
        for batch in batches:
            texts = [t or "" for t in batch.column(at).to_pylist()]
            keep = [s < THRESHOLD for a, b in runs(texts) for s, _ in scorer.score(texts[a:b])]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(work, schema)
