"""Byte-pair merging in batched numpy rounds, and the encode/decode operator for word-end vocabularies.

Symbols of many words lie in one flat array. Each round looks up every neighbouring pair by binary search
over the sorted pair keys, finds the lowest rank of each word, and merges that pair wherever the word has
it. A word whose pairs are all unknown leaves the array; what is left of it is its encoding.
"""

from __future__ import annotations

import heapq
import json

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_texts

NO_RANK = np.int64(1) << 60
#: Words with more symbols go through a heap, whose cost does not grow with the square of the length.
LONG_WORD = 1024
#: Words a worker remembers before it starts anew.
CACHE_WORDS = 300_000
#: Words merged together.
BATCH_WORDS = 20_000


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself if printable, else 256 and up."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters, extra = {}, 0
    for b in range(256):
        if b in shown:
            letters[b] = chr(b)
        else:
            letters[b] = chr(256 + extra)
            extra += 1
    return [letters[b] for b in range(256)]


class Merges:
    """A vocabulary's merges as sorted arrays."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.end = model.get("end_of_word_suffix") or ""
        self.specials = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.size = 1 + max([*self.vocab.values(), *self.specials.values()])
        self.names: dict[int, str] = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.specials.items()}
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        left = np.array([self.vocab[a] for a, _ in pairs], dtype=np.int64)
        right = np.array([self.vocab[b] for _, b in pairs], dtype=np.int64)
        joined = np.array([self.vocab[a + b] for a, b in pairs], dtype=np.int64)
        keys = left * self.size + right
        order = np.lexsort((np.arange(len(keys)), keys))
        keys, ranks, joined = keys[order], np.arange(len(keys))[order], joined[order]
        first = np.concatenate([[True], keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, bool)
        self.keys, self.ranks, self.joined = keys[first], ranks[first].astype(np.int64), joined[first]
        letters = byte_letters()
        self.byte_id = np.array([self.vocab[c] for c in letters], dtype=np.int64)
        self.last_id = np.array([self.vocab[c + self.end] for c in letters], dtype=np.int64)

    def lookup(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank (NO_RANK if there is none) and joined symbol of each pair."""
        keys = left * self.size + right
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        known = self.keys[at] == keys
        return np.where(known, self.ranks[at], NO_RANK), self.joined[at]

    def encode_words(self, words: list[bytes]) -> list[list[int]]:
        """Ids of each word, a word being the UTF-8 bytes of one pre-token."""
        out: list[list[int]] = [[]] * len(words)
        short = self._long_first(words, out)
        for a in range(0, len(short), BATCH_WORDS):
            part = short[a : a + BATCH_WORDS]
            flat, owner = self._rounds([words[i] for i in part])
            cuts = np.flatnonzero(np.diff(owner)) + 1
            ids, begin = flat.tolist(), 0
            for i, stop in zip(part, [*cuts.tolist(), len(ids)], strict=True):
                out[i] = ids[begin:stop]
                begin = stop
        return out

    def count_words(self, words: list[bytes]) -> list[int]:
        """Number of ids of each word: what survives the rounds."""
        out: list = [0] * len(words)
        short = self._long_first(words, out)
        for i in range(len(words)):
            if isinstance(out[i], list):
                out[i] = len(out[i])
        for a in range(0, len(short), BATCH_WORDS):
            part = short[a : a + BATCH_WORDS]
            _, owner = self._rounds([words[i] for i in part])
            for i, n in zip(part, np.bincount(owner, minlength=len(part)).tolist(), strict=True):
                out[i] = n
        return out

    def _long_first(self, words: list[bytes], out: list) -> list[int]:
        """Encodes the long words into `out`; gives the places of the others that are not empty."""
        short = []
        for i, w in enumerate(words):
            if len(w) > LONG_WORD:
                out[i] = self._by_heap(w)
            elif w:
                short.append(i)
        return short

    def _rounds(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
        raw = np.frombuffer(b"".join(words), dtype=np.uint8)
        sym = self.byte_id[raw]
        last = np.cumsum(sizes) - 1
        sym[last] = self.last_id[raw[last]]
        owner = np.repeat(np.arange(len(words)), sizes)
        done_sym, done_owner = [], []
        while len(sym):
            rank = np.full(len(sym), NO_RANK)
            inside = np.flatnonzero(owner[1:] == owner[:-1])
            found, joined = self.lookup(sym[inside], sym[inside + 1])
            rank[inside] = found
            starts = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
            lengths = np.diff(np.concatenate([starts, [len(sym)]]))
            low = np.minimum.reduceat(rank, starts)
            spread = np.repeat(low, lengths)
            over = spread == NO_RANK
            if over.any():
                done_sym.append(sym[over])
                done_owner.append(owner[over])
            chosen = (rank == spread) & ~over
            # in a run of overlapping choices (a a a), every other one from the left is merged
            here = np.flatnonzero(chosen)
            if len(here):
                new_run = np.concatenate([[True], np.diff(here) != 1])
                run_start = np.maximum.accumulate(np.where(new_run, np.arange(len(here)), 0))
                here = here[(np.arange(len(here)) - run_start) % 2 == 0]
                full = np.zeros(len(sym), dtype=np.int64)
                full[inside] = joined
                sym[here] = full[here]
                keep = ~over
                keep[here + 1] = False
                sym, owner = sym[keep], owner[keep]
            else:
                sym, owner = sym[:0], owner[:0]
        if not done_sym:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        flat, owners = np.concatenate(done_sym), np.concatenate(done_owner)
        order = np.argsort(owners, kind="stable")
        return flat[order], owners[order]

    def _by_heap(self, word: bytes) -> list[int]:
        sym = self.byte_id[np.frombuffer(word, dtype=np.uint8)].tolist()
        sym[-1] = int(self.last_id[word[-1]])
        after, before = [*range(1, len(sym)), -1], [*range(-1, len(sym) - 1)]
        ranks, joined = (x.tolist() for x in self.lookup(np.array(sym[:-1]), np.array(sym[1:])))
        heap = [(r, i, sym[i], sym[i + 1], j) for i, (r, j) in enumerate(zip(ranks, joined, strict=True)) if r < NO_RANK]
        heapq.heapify(heap)

        def push(i: int, j: int) -> None:
            (r,), (n,) = self.lookup(np.array([sym[i]]), np.array([sym[j]]))
            if r < NO_RANK:
                heapq.heappush(heap, (int(r), i, sym[i], sym[j], int(n)))

        while heap:
            _, i, a, b, new = heapq.heappop(heap)
            j = after[i]
            if sym[i] != a or j < 0 or sym[j] != b:
                continue
            sym[i], sym[j] = new, -1
            after[i] = after[j]
            if after[j] >= 0:
                before[after[j]] = i
                push(i, after[j])
            if before[i] >= 0:
                push(before[i], i)
        return [s for s in sym if s >= 0]


class WordCodec:
    """Encodes and decodes as the vocabulary's own library does: NFC, white space dropped, lower case, word ends."""

    def __init__(self, path: str):
        import regex

        self.merges = Merges(path)
        self.split = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\p{White_Space}\p{L}\p{N}]+")
        self.space = regex.compile(r"\p{White_Space}+")
        self.special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.merges.specials))) + ")") if self.merges.specials else None
        self.known: dict[str, tuple[int, str, str]] = {}  # by chunk
        self.words: dict[str, tuple[int, str, str]] = {}  # by pre-token

    def _normal(self, text: str) -> str:
        import unicodedata

        text = text if text.isascii() else unicodedata.normalize("NFC", text).replace("Σ", "σ")
        return text.lower()

    def _learn(self, chunks: list[str]) -> None:
        """Remembers chunks: whole words, words before a stop, and others cut by the pattern."""
        whole, stopped, mixed = [], [], []
        for c in chunks:
            if c.isalpha():
                whole.append(c)
            elif c[-1] in ".," and c[:-1].isalpha():
                stopped.append(c)
            else:
                mixed.append((c, self.split.findall(c)))
        if len(self.words) > CACHE_WORDS:
            self.words.clear()
        needed = {c[:-1] for c in stopped}.union(whole, ".,", *(p for _, p in mixed))
        words, names = [w for w in needed if w not in self.words], self.merges.names
        for w, ids in zip(words, self.merges.encode_words([w.encode("utf-8", "surrogatepass") for w in words]), strict=True):
            self.words[w] = (len(ids), " ".join(map(str, ids)), " ".join([names[i] for i in ids]))
        found, known = self.words, self.known
        for c in whole:
            known[c] = found[c]
        stops = {s: found[s] for s in ".,"}
        for c in stopped:
            (n, i, d), (sn, si, sd) = found[c[:-1]], stops[c[-1]]
            known[c] = (n + sn, f"{i} {si}", f"{d} {sd}")
        for c, piece in mixed:
            own = [found[w] for w in piece]
            known[c] = (sum([f[0] for f in own]), " ".join([f[1] for f in own]), " ".join([f[2] for f in own]))

    def parts(self, texts: list[str]) -> list[list[str]]:
        """White-space-free chunks of each text, normal; strings of special tokens stand alone, after a blank."""
        out = []
        for text in texts:
            if self.special is not None and "<|" in text and self.special.search(text):
                chunks = [c for k, s in enumerate(self.special.split(text)) for c in ([" " + s] if k % 2 else self._chunks(s))]
            else:
                chunks = self._chunks(text)
            out.append(chunks)
        return out

    def _chunks(self, text: str) -> list[str]:
        text = self._normal(text)
        # str.split() also cuts at four control characters that are not white space
        if any(c in text for c in "\x1c\x1d\x1e\x1f"):
            return [c for c in self.space.split(text) if c]
        return text.split()

    def encode(self, texts: list[str]) -> list[tuple[int, str, str]]:
        """(number of ids, ids joined by spaces, decoded text) of each text."""
        parts = self.parts(texts)
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
        if not self.known:
            self.known.update({" " + s: (1, str(i), s) for s, i in self.merges.specials.items()})
        missing = [c for c in set().union(*parts) if c not in self.known]
        if missing:
            self._learn(missing)
        out = []
        for chunks in parts:
            found = list(map(self.known.__getitem__, chunks))
            counts, ids, names = zip(*found, strict=True) if found else ((), (), ())
            out.append((sum(counts), " ".join(ids), " ".join(names)))
        return out


def encode_decode(docs: DataFrame, vocabulary: str, *, keep_ids: bool = False) -> DataFrame:
    """Encodes every whole text and decodes the ids again.

    Per row: doc_id, n_tokens, ids_sha256, decoded_sha256, and with `keep_ids` also `ids` (decimal, one space
    between) and `decoded`. Null and empty texts have no ids and decode to the empty text; repeated rows and
    ties give equal rows; an empty table gives an empty one; other columns are not read.
    """

    def make():
        from hashlib import sha256

        codec = WordCodec(vocabulary)

        def handle(part):
            got = codec.encode([t or "" for t in part["text"]])
            out = {
                "doc_id": part["doc_id"],
                "n_tokens": [g[0] for g in got],
                "ids_sha256": [sha256(g[1].encode()).hexdigest() for g in got],
                "decoded_sha256": [sha256(g[2].encode("utf-8")).hexdigest() for g in got],
            }
            if keep_ids:
                out |= {"ids": [g[1] for g in got], "decoded": [g[2] for g in got]}
            return out

        return handle

    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + (", ids string, decoded string" if keep_ids else "")
    return map_texts(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text")), make, schema)
