"""Token counts by rank-synchronous merging of batched pre-tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import CACHE_WORDS, Merges
from .common import map_texts

#: Of a chunk whose count depends on its neighbours.
OPEN = -1


class ByteCounter:
    """Counts what the vocabulary's own library would give, without special tokens of its own making.

    A chunk between two single spaces is cut the same way wherever it stands, if it is not empty and has no
    white space at its edges; its count is remembered. Texts with other chunks are cut as a whole.
    """

    def __init__(self, path: str):
        import regex

        self.merges = Merges(path)
        self.split = regex.compile(
            r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
        )
        self.special = regex.compile("|".join(map(regex.escape, sorted(self.merges.specials)))) if self.merges.specials else None
        self.first: dict[str, int] = {}  # chunks at the beginning of a text
        self.after: dict[str, int] = {}  # chunks after a space
        self.words: dict[str, int] = {}  # pre-tokens

    def _count_words(self, words) -> None:
        new = sorted([w for w in set(words) if w not in self.words])
        self.words.update(zip(new, self.merges.count_words([w.encode("utf-8", "surrogatepass") for w in new]), strict=True))

    def _learn(self, chunks, known: dict[str, int], lead: str) -> None:
        plain, stopped, mixed = [], [], []
        for c in chunks:
            if not c or c[0].isspace() or c[-1].isspace():
                known[c] = OPEN
            elif c.isalpha():
                plain.append(c)
            elif c[-1] in ".," and c[:-1].isalpha():
                stopped.append(c)
            else:
                mixed.append((c, self.split.findall(lead + c)))
        self._count_words([lead + c for c in plain] + [lead + c[:-1] for c in stopped] + [c[-1] for c in stopped] + [w for _, ws in mixed for w in ws])
        count = self.words
        for c in plain:
            known[c] = count[lead + c]
        for c in stopped:
            known[c] = count[lead + c[:-1]] + count[c[-1]]
        for c, ws in mixed:
            known[c] = sum([count[w] for w in ws])

    def _plain(self, segments: list[str]) -> list[int]:
        if len(self.after) > CACHE_WORDS or len(self.words) > CACHE_WORDS or len(self.first) > CACHE_WORDS:
            self.first.clear(), self.after.clear(), self.words.clear()
        parts = [s.split(" ") for s in segments]
        if missing := [c for c in {p[0] for p in parts} if c not in self.first]:
            self._learn(missing, self.first, "")
        if missing := [c for c in set().union(*(p[1:] for p in parts)) if c not in self.after]:
            self._learn(missing, self.after, " ")
        out, whole = [], []
        for k, (text, p) in enumerate(zip(segments, parts, strict=True)):
            if not text:
                out.append(0)
                continue
            counts = list(map(self.after.__getitem__, p[1:]))
            counts.append(self.first[p[0]])
            if min(counts) == OPEN:
                whole.append((k, self.split.findall(text)))
                out.append(0)
            else:
                out.append(sum(counts))
        if whole:
            self._count_words(w for _, ws in whole for w in ws)
            for k, ws in whole:
                out[k] = sum(map(self.words.__getitem__, ws))
        return out

    def count(self, texts: list[str]) -> list[int]:
        segments, owner, out = [], [], [0] * len(texts)
        for k, t in enumerate(texts):
            cut = self.special.split(t) if self.special is not None and "<|" in t else [t]
            out[k] += len(cut) - 1  # each special string is one token
            segments += cut
            owner += [k] * len(cut)
        for k, n in zip(owner, self._plain(segments), strict=True):
            out[k] += n
        return out


def token_counts(docs: DataFrame, vocabulary: str, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes (UTF-8), n_tokens and over_limit of every whole text.

    Null and empty texts have no bytes and no tokens. Repeated rows give equal rows, an empty table an empty
    one, and other columns are not read.
    """

    def make():
        counter = ByteCounter(vocabulary)

        def handle(part):
            texts = [t or "" for t in part["text"]]
            n = counter.count(texts)
            return {
                "doc_id": part["doc_id"],
                "n_bytes": [len(t) if t.isascii() else len(t.encode("utf-8")) for t in texts],
                "n_tokens": n,
                "over_limit": [x > limit for x in n],
            }

        return handle

    return map_texts(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text")), make, "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean")
