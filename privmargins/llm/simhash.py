"""SimHash fingerprints of word shingles and their groups within a Hamming radius, by BK-trees.

Two fingerprints within radius r agree on one of r+1 blocks of their bits. Those that agree on the first bits of a block
form a shard, of about SHARD fingerprints whatever the corpus has: a BK-tree over it, whose children
are keyed by their integer distance to the parent, is searched by the shard's own fingerprints along the edges
that the radius allows. Shards that come out large are dealt anew by whole blocks and parts of the rest, and what is still large is
searched tree by tree. Each tree gives a spanning forest of its links, never all pairs.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, map_texts, materialize, ship
from .graph import components

BITS = 64
LEAF = 32  # fingerprints of a node that has no children
SHARD = 1024  # fingerprints that a shard has on average
TREE = 8192  # fingerprints of one tree at most, about; larger shards have several
QUERIES = 512  # fingerprints searched for at once
#: Keys of large shards, and doc_ids of texts to read again, are broadcast up to this many (16 MB); beyond, they are joined by a shuffle.
BROADCAST_KEYS = 1_000_000


def shingle_hashes(text: str, width: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of `width` words, repeats included; of all words if there are fewer; none without words."""
    from xxhash import xxh64_intdigest

    words = text.encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z only, and the six ASCII blanks
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    ends, at = [], -1
    for w in words:
        at += len(w) + 1
        ends.append(at)
    if len(words) <= width:
        return np.array([xxh64_intdigest(line, 42)], np.uint64)
    starts = [0] + [e + 1 for e in ends[: len(words) - width]]
    return np.fromiter((xxh64_intdigest(line[s:e], 42) for s, e in zip(starts, ends[width - 1 :], strict=True)), np.uint64, len(starts))


def fingerprint(hashes: np.ndarray) -> int:
    """A bit is 1 if it is set in over half the hashes; 0 without hashes."""
    if not len(hashes):
        return 0
    bits = np.unpackbits(hashes.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
    on = 2 * bits.sum(axis=0, dtype=np.int64) > len(hashes)
    return int.from_bytes(np.packbits(on).tobytes(), "big")


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """doc_id and fp (64 bits in a long) of every whole text; null and empty texts and texts without words have 0."""

    def make():
        def handle(part):
            values = np.array([fingerprint(shingle_hashes(t or "", width)) for t in part["text"]], np.uint64)
            return {"doc_id": part["doc_id"], "fp": values.view(np.int64)}

        return handle

    return map_texts(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text")), make, "doc_id bigint, fp bigint")


class Tree:
    """A BK-tree over fingerprints of one or more 64-bit words, with leaves of up to LEAF of them; searched by many at once."""

    def __init__(self, values: np.ndarray, places: np.ndarray):
        self.values, self.places, self.children = values, places, {}
        if len(values) > LEAF:
            far = distances(values[1:], values[:1])[:, 0]
            if not far.any():
                return
            order = np.argsort(far, kind="stable")
            edges = np.flatnonzero(np.diff(far[order], prepend=-1, append=-1))
            for s, e in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
                own = order[s:e] + 1
                self.children[int(far[order[s]])] = Tree(values[own], places[own])
            self.values, self.places = values[:1], places[:1]

    def search(self, queries: np.ndarray, who: np.ndarray, radius: int, tally: list[int] | None = None):
        """Yields (places of queries, places of fingerprints, distances) within `radius`; children are entered only along edges that it allows.

        `tally[0]` counts the pairs that are compared.
        """
        if tally is not None:
            tally[0] += len(queries) * len(self.values)
        near = distances(queries, self.values)
        q, v = np.nonzero(near <= radius)
        if len(q):
            yield who[q], self.places[v], near[q, v]
        for d, child in self.children.items():
            go = np.abs(near[:, 0] - d) <= radius
            if go.any():
                yield from child.search(queries[go], who[go], radius, tally)


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Differing bits of each fingerprint of `a` (rows of words) with each of `b`."""
    return np.bitwise_count(a[:, None] ^ b[None, :]).sum(axis=2, dtype=np.int16)


class Forest:
    """A spanning forest of the links between a tree's fingerprints, and links from others that are searched for in it.

    `levels` are distances, ascending, the last one the radius: links of an earlier level are taken first, so that a forest has the
    nearest ones. A link's level is its place among them.
    """

    def __init__(self, values: np.ndarray, levels: tuple[int, ...]):
        self.values, self.levels = values, levels
        self.tree, self.root, self.tally = Tree(values, np.arange(len(values))), list(range(len(values))), [0]

    def find(self, i: int) -> int:
        root = self.root
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    def edges(self) -> list[tuple[int, int, int]]:
        """(place, place, level) of the links of a spanning forest, no more than there are fingerprints."""
        out = []
        for level, radius in enumerate(self.levels):
            for a in range(0, len(self.values), QUERIES):
                who = np.arange(a, min(a + QUERIES, len(self.values)))
                for i, j, _ in self.tree.search(self.values[who], who, radius, self.tally):
                    for x, y in zip(i.tolist(), j.tolist(), strict=True):
                        u, v = self.find(x), self.find(y)
                        if u != v:
                            self.root[max(u, v)] = min(u, v)
                            out.append((x, y, level))
        return out

    def attached(self, values: np.ndarray) -> list[tuple[int, int, int]]:
        """(place among `values`, place in the tree, level): of each that has links, the nearest one into each component of the tree.

        The components are those of `edges`, if that was called.
        """
        out = []
        for a in range(0, len(values), QUERIES):
            who = np.arange(a, min(a + QUERIES, len(values)))
            found = list(self.tree.search(values[who], who, self.levels[-1], self.tally))
            if not found:
                continue
            i, j, d = (np.concatenate(x) for x in zip(*found, strict=True))
            level, seen = np.searchsorted(self.levels, d), set()
            for k in np.lexsort((j, d, i)).tolist():
                x, y = int(i[k]), int(j[k])
                if (x, self.find(y)) not in seen:
                    seen.add((x, self.find(y)))
                    out.append((x, y, int(level[k])))
        return out


def forest(values: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Places (child, root) of a spanning forest of all links within `radius` among the fingerprints."""
    own = Forest(values, (radius,))
    own.edges()
    top = np.array([own.find(i) for i in range(len(values))], np.int64)
    child = np.flatnonzero(top != np.arange(len(top)))
    return child, top[child]


def cuts(width: int, parts: int) -> list[tuple[int, int]]:
    """(shift, bits) of `parts` nearly equal runs of `width` bits."""
    edges = [k * width // parts for k in range(parts + 1)]
    return [(a, b - a) for a, b in zip(edges, edges[1:], strict=False)]


def block_of(k: int, radius: int):
    """(bits of block `k` of radius + 1, its width, the other bits)."""
    shift, width = cuts(BITS, radius + 1)[k]
    block = F.shiftrightunsigned("fp", shift).bitwiseAND((1 << width) - 1)
    low = F.col("fp").bitwiseAND((1 << shift) - 1) if shift else F.lit(0).cast("bigint")
    high = F.shiftleft(F.shiftrightunsigned("fp", shift + width), shift) if shift + width < BITS else F.lit(0).cast("bigint")
    return block, width, low.bitwiseOR(high)


def shard_keys(radius: int, bits: int) -> list:
    """A key per block: its first `bits` bits, or all that it has."""
    keys = []
    for k in range(radius + 1):
        block, width, _ = block_of(k, radius)
        keys.append(F.shiftrightunsigned(block, max(0, width - bits)) * 64 + k)
    return keys


def finer_keys(radius: int) -> list:
    """By block, a key per part of the other bits: the whole block and the part. Of two that agree on a block, and differ in `radius`
    bits at most, one part is the same."""
    out = []
    for k in range(radius + 1):
        block, width, rest = block_of(k, radius)
        parts = [F.shiftrightunsigned(rest, s).bitwiseAND((1 << w) - 1) for s, w in cuts(BITS - width, radius + 1)]
        out.append(F.array(*[F.xxhash64(F.lit(64 * k + m), block, part) for m, part in enumerate(parts)]))
    return out


def links(nodes: DataFrame, radius: int) -> DataFrame:
    """(a, b): a spanning forest, tree by tree, of the links within `radius`; nodes: rep and fp, both distinct."""
    n = nodes.count()
    bits = max(0, (n // SHARD).bit_length())
    rows = nodes.select("rep", "fp", F.posexplode(F.array(*shard_keys(radius, bits))).alias("block", "key"))
    large = materialize(rows.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > TREE).select("key"), "largeshards")
    n_large = large.count()
    if n_large:
        wanted = F.broadcast(large) if n_large <= BROADCAST_KEYS else large
        again = F.element_at(F.array(*finer_keys(radius)), F.col("block") + 1)
        finer = rows.join(wanted, "key", "left_semi").select("rep", "fp", F.explode(again).alias("key"))
        rows = rows.join(wanted, "key", "left_anti").select("rep", "fp", "key").unionByName(finer)
    rows = rows.select("key", F.col("rep").alias("name"), F.col("fp").alias("sign"))
    return searched(rows, F.lit(1), TREE, lambda column: column.to_numpy().view(np.uint64)[:, None], lambda values: Forest(np.concatenate(values), (radius,)))


def searched(rows: DataFrame, size, most: int, signs, plant) -> DataFrame:
    """(a, b): a spanning forest, tree by tree, of the links of the rows of each key; rows: key, name and sign.

    `signs` reads a column of them, and `plant` makes a tree (a Forest, or Copies) of a list of what it has read. A key whose rows have
    more than `most` of `size` together has several trees, dealt to as many tasks; its rows are searched for in each tree
    before their own, and pass by without being held. A task holds one tree.
    """
    ship(rows.sparkSession)
    sizes = rows.groupBy("key").agg(F.count("*").alias("n"), F.sum(size).alias("size")).where("n > 1").select("key", F.greatest(F.lit(1), F.ceil(F.col("size") / most)).cast("int").alias("parts"))
    sized = rows.join(sizes, "key").withColumn("own", F.pmod(F.xxhash64("name"), F.col("parts")).cast("int"))
    # role 1: in the tree, 2: searched for in it
    here = F.array(F.struct(F.col("own").alias("part"), F.lit(1).alias("role")))
    there = F.transform(F.sequence(F.lit(0), F.col("own") - 1), lambda p: F.struct(p.alias("part"), F.lit(2).alias("role")))
    dealt = sized.select("key", "name", "sign", F.inline(F.when(F.col("own") == 0, here).otherwise(F.concat(here, there))))
    dealt = dealt.repartition("key", "part").sortWithinPartitions("key", "part", "role", "name")

    def work(batches):
        import pyarrow as pa

        def sent(links, a, b):
            x, y = (np.array([link[k] for link in links], np.int64) for k in (0, 1))
            return pa.RecordBatch.from_arrays([pa.array(a[x], pa.int64()), pa.array(b[y], pa.int64())], names=["a", "b"])

        at, names, values, found = None, [], [], None

        def planted():  # the tree's rows are all there
            name, own = np.concatenate(names), plant(values)
            return name, own, sent(own.edges() if len(name) > 1 else [], name, name)

        for batch in batches:
            if not batch.num_rows:
                continue
            key, part, role, name = (batch.column(batch.schema.names.index(c)).to_numpy() for c in ("key", "part", "role", "name"))
            sign = signs(batch.column(batch.schema.names.index("sign")))
            edges = np.flatnonzero((np.diff(key) != 0) | (np.diff(part) != 0) | (np.diff(role) != 0)) + 1
            for s, e in zip([0, *edges.tolist()], [*edges.tolist(), len(key)], strict=True):
                if (key[s], part[s]) != at:
                    if names and found is None:
                        yield planted()[2]
                    at, names, values, found = (key[s], part[s]), [], [], None
                if role[s] == 1:
                    names.append(name[s:e])
                    values.append(sign[s:e])
                elif names:
                    if found is None:
                        found = planted()
                        yield found[2]
                    yield sent(found[1].attached(sign[s:e]), name[s:e], found[0])
        if names and found is None:
            yield planted()[2]

    return dealt.select("key", "part", "role", "name", "sign").mapInArrow(work, "a bigint, b bigint")


def groups(docs: DataFrame, width: int = 3, radius: int = 2) -> DataFrame:
    """doc_id, fingerprint (16 hex digits) and component_id: the smallest doc_id that links reach.

    Links join fingerprints at `radius` or fewer differing bits. Texts with one fingerprint are one node, so
    copies are never paired. Null and empty texts have fingerprint zero and are linked like any other. Rows
    that share a doc_id are one document each, with the doc_id's smallest reach; rows without a doc_id get their
    fingerprint but count for no component's smallest doc_id. An empty table gives an empty one.
    """
    own = materialize(fingerprints(docs, width), "fingerprints")
    nodes = materialize(own.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("least")).select("fp", "least", F.xxhash64("fp").alias("rep")), "nodes")
    # a fingerprint is its own node name; the smallest doc_id comes in when the components are known
    linked = components(links(nodes.select(F.col("fp").alias("rep"), "fp"), radius))
    named = nodes.join(linked.select(F.col("node").alias("fp"), "root"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = materialize(named, "named")
    smallest = named.groupBy("root").agg(F.min("least").alias("component_id"))
    final = named.join(smallest, "root").select("fp", "component_id")
    return own.join(final, "fp", "left").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# --- near copies by similarity: many bits, shards by runs of them, trees over the rest ---------------------------------

#: 64-bit words of the fingerprint of words, cut into shard keys of KEY_BITS.
KEY_WORDS, KEY_BITS = 12, 24
#: 64-bit words of the fingerprint of shingles, which trees are built over.
SIGN_WORDS = 16
#: Standard errors of the estimated distance: pairs up to so many beyond the limit are candidates. What they are is decided exactly.
SLACK = 5
GRAMS = 1 << 20  # shingles of one tree of shingle sets at most, about; larger families have several
LONG = 5  # letters of a word that counts for shard keys, where a text has such words


def spread(hashes: np.ndarray, words: int) -> np.ndarray:
    """`words` independent 64-bit words from each hash: odd multiples, mixed by shifts."""
    factors = np.random.default_rng(97).integers(1, 2**63, words, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    x = hashes[:, None] * factors[None, :]
    x ^= x >> np.uint64(31)
    x *= np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def majority(hashes: np.ndarray, words: int, chunk: int = 4096) -> np.ndarray:
    """`words` fingerprint words: a bit is 1 if it is set in over half of the hashes' words."""
    on = np.zeros(64 * words, np.int64)
    for a in range(0, len(hashes), chunk):
        part = spread(hashes[a : a + chunk], words)
        on += np.unpackbits(part.astype(">u8").view(np.uint8).reshape(len(part), -1), axis=1).sum(axis=0, dtype=np.int32)
    return np.packbits(2 * on > len(hashes)).view(">u8").astype(np.uint64)


def text_name(text: str) -> int:
    """A number for the words of a text, A-Z in lower case."""
    from xxhash import xxh64_intdigest

    return xxh64_intdigest(b" ".join(text.encode("utf-8", "surrogatepass").lower().split()), 7)


def wide_fingerprint(text: str, width: int) -> tuple[int, np.ndarray, np.ndarray]:
    """(name of the text's words, fingerprint words of its different words, and of its different shingles)."""
    from xxhash import xxh64_intdigest

    name, different = text_name(text), set(text.encode("utf-8", "surrogatepass").lower().split())
    own = {w for w in different if len(w) >= LONG} or different
    keyed = np.fromiter((xxh64_intdigest(w, 42) for w in own), np.uint64, len(own))
    return name, majority(np.sort(keyed), KEY_WORDS), majority(np.unique(shingle_hashes(text, width)), SIGN_WORDS)


def farthest(similarity: float, bits: int) -> int:
    """The distance up to which pairs may be of this Jaccard similarity: the angle of two shingle sets, as a share of half a turn, is
    the chance that a bit differs."""
    share = np.arccos(2 * similarity / (1 + similarity)) / np.pi
    return int(bits * share + SLACK * np.sqrt(bits * share * (1 - share)))


def key_runs(words: np.ndarray) -> np.ndarray:
    """The fingerprint's runs of KEY_BITS bits, each marked by its place."""
    bits = np.unpackbits(words.astype(">u8").view(np.uint8))
    runs = bits[: len(bits) // KEY_BITS * KEY_BITS].reshape(-1, KEY_BITS)
    values = runs.astype(np.int64) @ (1 << np.arange(KEY_BITS, dtype=np.int64))
    return values | np.arange(len(values), dtype=np.int64) << KEY_BITS


def near_links(nodes: DataFrame, similarity: float) -> DataFrame:
    """(a, b): a spanning forest, tree by tree, of the pairs whose shingle fingerprints say that they may have this `similarity`.

    nodes: name, keys (array of long) and sign (bytes), one row per name.
    """
    keyed = nodes.select("name", F.explode("keys").alias("key"))
    again = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key")
    live = materialize(keyed.join(again, "key"), "shards")
    dealt = live.join(nodes.select("name", "sign"), "name").select("key", "name", "sign")
    radius = farthest(similarity, 64 * SIGN_WORDS)

    def signs(column):
        return np.frombuffer(b"".join(column.to_pylist()), np.uint64).reshape(-1, SIGN_WORDS)

    return searched(dealt, F.lit(1), TREE, signs, lambda values: Forest(np.concatenate(values), (radius,))).distinct()


class Copies:
    """Sets of shingles with an index, and the links between those that have the similarity.

    What has it with a set shares all but a few of its shingles, so it has one of any few and one more: the rarest are looked up.
    """

    def __init__(self, sets: list[np.ndarray], similarity: float):
        self.sets, self.similarity, self.sizes = sets, similarity, np.array([len(s) for s in sets], np.int64)
        self.grams, flat = np.unique(np.concatenate(sets), return_inverse=True)
        ends = np.cumsum(self.sizes)
        self.places = [flat[e - n : e].astype(np.int32) for e, n in zip(ends.tolist(), self.sizes.tolist(), strict=True)]
        self.often = np.bincount(flat, minlength=len(self.grams))
        self.start = np.concatenate([[0], np.cumsum(self.often)])
        self.owner = np.repeat(np.arange(len(sets), dtype=np.int32), self.sizes)[np.argsort(flat, kind="stable")]
        self.marked, self.top = np.zeros(len(self.grams), bool), np.arange(len(sets))

    def alike(self, own: np.ndarray, size: int, at: int = -1) -> np.ndarray:
        """Those after `at` and out of its component that have the similarity with a set of `size`; `own`: its shingles that are known here."""
        few = size - int(np.ceil(self.similarity * size - 1e-9)) + 1 - (size - len(own))
        if few <= 0 or not size:
            return np.zeros(0, np.int64)
        rare = own[np.argsort(self.often[own], kind="stable")[:few]]
        who = np.unique(np.concatenate([self.owner[self.start[g] : self.start[g + 1]] for g in rare.tolist()]))
        n = self.sizes[who]
        who = who[(np.minimum(n, size) / np.maximum(n, size) >= self.similarity) & (who > at)]
        if at >= 0:
            who = who[self.top[who] != self.top[at]]
        if not len(who):
            return who
        self.marked[own] = True
        n = self.sizes[who]
        shared = np.add.reduceat(self.marked[np.concatenate([self.places[w] for w in who.tolist()])], np.cumsum(n) - n, dtype=np.int64)
        self.marked[own] = False
        return who[shared / (n + size - shared) >= self.similarity]

    def edges(self) -> list[tuple[int, int]]:
        """(place, place) of the links of a spanning forest of all that there are."""
        out = []
        for x in range(len(self.sets)):
            for y in self.alike(self.places[x], len(self.sets[x]), x).tolist():
                u, v = self.top[x], self.top[y]
                if u != v:
                    self.top[self.top == max(u, v)] = min(u, v)
                    out.append((x, y))
        return out

    def attached(self, sets: list[np.ndarray]) -> list[tuple[int, int]]:
        """(place among `sets`, place here): of each that has links, one into each component; these are those of `edges`, if that was called."""
        out = []
        for x, own in enumerate(sets):
            at = np.minimum(np.searchsorted(self.grams, own), len(self.grams) - 1)
            found = self.alike(at[self.grams[at] == own], len(own)) if len(self.grams) else []
            out += [(x, int(found[k])) for k in np.unique(self.top[found], return_index=True)[1]] if len(found) else []
        return out


def verified(pairs: DataFrame, docs: DataFrame, own: DataFrame, width: int, similarity: float) -> DataFrame:
    """(a, b): a spanning forest, tree by tree, of the links of this similarity of shingle sets, within each family that `pairs` (a, b: names)
    connect. `own`: doc_id and name of the rows of `docs`.

    Pairs only say who may be alike: of a family all are compared that no link has joined yet, so a pair that turns out to be no link
    stands in no other's way. Only the texts of the families are read again, one of each.
    """
    families = components(pairs).select(F.col("node").alias("name"), F.col("root").alias("key"))
    wanted = materialize(own.join(families, "name").groupBy("name").agg(F.min("doc_id").alias("doc_id")).select("doc_id").distinct(), "wanted")
    wanted = F.broadcast(wanted) if wanted.count() <= BROADCAST_KEYS else wanted  # texts are not shuffled for a few of them

    def make():
        def handle(part):
            return {
                "name": [int(np.uint64(text_name(t or "")).astype(np.int64)) for t in part["text"]],
                "sign": [np.unique(shingle_hashes(t or "", width)).tobytes() for t in part["text"]],
            }

        return handle

    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").join(wanted, "doc_id", "left_semi")
    grams = map_texts(texts, make, "name bigint, sign binary").dropDuplicates(["name"])
    rows = materialize(grams.join(families, "name").select("key", "name", "sign"), "grams")

    def signs(column):
        return [np.frombuffer(v, np.uint64) for v in column.to_pylist()]

    return searched(rows, F.length("sign") / 8, GRAMS, signs, lambda values: Copies([v for part in values for v in part], similarity))


def near_groups(docs: DataFrame, width: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id and component_id: the smallest doc_id that links of this similarity of word shingles reach.

    Texts with the same words (A-Z in lower case) are one node. Two nodes meet in a shard if they agree on one of 32 runs of 24 bits of
    a SimHash of their longer words; there, a BK-tree over a 1024-bit SimHash of their shingles says who may be near. Its estimate
    of a similarity of 0.8 has a standard error of 0.014. Whom such pairs connect are a family, and within it the shingle sets
    themselves decide. Texts without words are one node.
    """

    def make():
        def handle(part):
            got = [wide_fingerprint(t or "", width) for t in part["text"]]
            return {
                "doc_id": part["doc_id"],
                "name": [int(np.uint64(g[0]).astype(np.int64)) for g in got],
                "keys": [key_runs(g[1]) for g in got],
                "sign": [g[2].tobytes() for g in got],
            }

        return handle

    raw = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").where("doc_id is not null")
    own = materialize(map_texts(raw, make, "doc_id bigint, name bigint, keys array<bigint>, sign binary"), "wide")
    nodes = materialize(own.groupBy("name").agg(F.min("doc_id").alias("least"), F.first("keys").alias("keys"), F.first("sign").alias("sign")), "nodes")
    found = materialize(near_links(nodes, similarity), "nearlinks")
    linked = components(materialize(verified(found, docs, own.select("doc_id", "name"), width, similarity), "truelinks"))
    named = materialize(nodes.select("name", "least").join(linked.select(F.col("node").alias("name"), "root"), "name", "left").select("name", "least", F.coalesce("root", "name").alias("root")), "named")
    smallest = named.groupBy("root").agg(F.min("least").alias("component_id"))
    return own.select("doc_id", "name").join(named.join(smallest, "root").select("name", "component_id"), "name").select("doc_id", "component_id")


def keep_first(docs: DataFrame, width: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of `docs`, all columns, less those whose group of near copies has a smaller doc_id; of equal doc_ids all rows stay.

    Rows without a doc_id stay. Null and empty texts are copies of one another.
    """
    found = near_groups(docs, width, similarity).where("doc_id > component_id").select("doc_id").distinct()
    (gone,) = fresh(docs, "gone")
    return docs.join(found.select(F.col("doc_id").alias(gone)), F.col("doc_id").cast("bigint") == F.col(gone), "left_anti")
