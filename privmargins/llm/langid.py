"""Language identification by hyperdimensional profiles.

Every letter has a random +1/-1 vector. A letter n-gram binds its letters' vectors, each rotated by its place,
into one vector by multiplication; a text or a language bundles the vectors of its n-grams by addition. A
text's language is the prototype with the largest cosine. As bundling is linear, the dot product of a text
with a prototype is the sum of its n-grams' dot products, which a table holds for every possible n-gram.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.blas import one_thread
from .common import map_texts, ship

LETTERS = 64  # letter codes; 0 is everything that is no letter
NGRAM = 3
DIMENSIONS = 1024
SHARPNESS = 2.4
UNDETERMINED = "und"


def letter_codes() -> np.ndarray:
    """Code of each code point: 0 if no letter; a-z have their own; other letters share the rest by their lower case."""
    import sys
    import unicodedata

    codes = np.zeros(sys.maxunicode + 1, np.int64)
    for cp in range(sys.maxunicode + 1):
        c = chr(cp)
        if unicodedata.category(c)[0] == "L":
            low = ord(c.lower()[0])
            codes[cp] = low - 96 if 97 <= low <= 122 else 27 + (low * 40503 >> 4) % (LETTERS - 27)
    return codes


def gram_ids(texts: list[str], codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(id of each n-gram, number of n-grams of each text, number of letters of each text).

    Runs of other characters count as one boundary; every text has a boundary before and after.
    """
    joined = "\n" + "\n\n".join(texts) + "\n"
    code = codes[np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)]
    size = np.fromiter((len(t) + 2 for t in texts), np.int64, len(texts))
    owner = np.repeat(np.arange(len(texts)), size)
    letter = code > 0
    keep = letter.copy()
    keep[1:] |= letter[:-1]  # the first character after a run of letters is its boundary
    keep[np.cumsum(size) - size] = True
    code, owner = code[keep], owner[keep]
    gram = (code[:-2] * LETTERS + code[1:-1]) * LETTERS + code[2:]
    same = owner[2:] == owner[:-2]
    return gram[same], np.bincount(owner[2:][same], minlength=len(texts)), np.bincount(owner, weights=code > 0, minlength=len(texts))


def gram_counts(docs: DataFrame, label: str) -> DataFrame:
    """(label, gram, n) over all rows with a label: each task sums its own rows first."""
    ship(docs.sparkSession)

    def work(batches):
        import pyarrow as pa

        codes, seen = letter_codes(), {}
        for batch in batches:
            texts, names = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for name in set(names):
                mine = [t for t, n in zip(texts, names, strict=True) if n == name and t]
                for a in range(0, len(mine), 256):
                    gram, _, _ = gram_ids(mine[a : a + 256], codes)
                    seen.setdefault(name, np.zeros(LETTERS**NGRAM, np.int64))
                    seen[name] += np.bincount(gram, minlength=LETTERS**NGRAM)
        for name, counts in seen.items():
            there = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([name] * len(there), pa.string()), pa.array(there, pa.int64()), pa.array(counts[there], pa.int64())], names=["label", "gram", "n"])

    part = docs.select("text", F.col(label).alias("label")).where(F.col("label").isNotNull() & F.col("text").isNotNull())
    return part.mapInArrow(work, "label string, gram bigint, n bigint").groupBy("label", "gram").agg(F.sum("n").alias("n"))


def letter_vectors(seed: int = 20260) -> np.ndarray:
    return np.random.default_rng(seed).choice(np.array([-1, 1], np.int8), size=(LETTERS, DIMENSIONS))


def gram_vectors(grams: np.ndarray, letters: np.ndarray) -> np.ndarray:
    """Bound vector of each n-gram: the letter at place p is rotated by NGRAM-1-p before multiplying."""
    out = np.ones((len(grams), DIMENSIONS), np.int8)
    rest = grams
    for turn in range(NGRAM):
        out *= np.roll(letters, turn, axis=1)[rest % LETTERS]
        rest = rest // LETTERS
    return out


class Profiles:
    """Language prototypes and the table of every n-gram's dot product with each of them."""

    def __init__(self, labels: list[str], prototypes: np.ndarray):
        self.labels = labels
        norms = np.linalg.norm(prototypes, axis=1, keepdims=True)
        self.prototypes = prototypes / np.where(norms == 0, 1, norms)
        letters = letter_vectors()
        self.table = np.concatenate([gram_vectors(np.arange(a, min(a + 8192, LETTERS**NGRAM)), letters) @ self.prototypes.T.astype(np.float32) for a in range(0, LETTERS**NGRAM, 8192)]) if labels else np.zeros((LETTERS**NGRAM, 0), np.float32)

    @classmethod
    def learn(cls, docs: DataFrame, label: str = "lang") -> Profiles:
        """Bundles all n-grams of all labelled rows. What all languages share is taken off each prototype.

        The driver gets one row per language and n-gram that occurs: at most 64^3 a language, however many rows.
        """
        one_thread()
        rows = gram_counts(docs, label).toPandas()
        labels = sorted(rows["label"].unique().tolist())
        letters, sums = letter_vectors(), np.zeros((len(labels), DIMENSIONS))
        for k, name in enumerate(labels):
            mine = rows[rows["label"] == name].sort_values("gram")
            for a in range(0, len(mine), 8192):
                part = mine.iloc[a : a + 8192]
                sums[k] += part["n"].to_numpy(np.float64) @ gram_vectors(part["gram"].to_numpy(), letters)
        unit = sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-12)
        if len(labels) > 1:
            unit = unit - unit.mean(axis=0)
        return cls(labels, unit)

    def score(self, texts: list[str], codes: np.ndarray) -> list[tuple[str, float]]:
        """(language, its share in a softmax of the cosines); texts without letters are undetermined at 0.

        A text's norm is taken as that of a bundle of nearly orthogonal n-grams, sqrt(DIMENSIONS * number of n-grams);
        it is common to all languages, so the order of the cosines does not depend on it.
        """
        gram, number, letter = gram_ids(texts, codes)
        if not self.labels:
            return [(UNDETERMINED, 0.0)] * len(texts)
        sums = np.zeros((len(texts), len(self.labels)))
        some = np.flatnonzero(number)
        starts = (np.cumsum(number) - number)[some]
        if len(gram):
            sums[some] = np.add.reduceat(self.table[gram].astype(np.float64), starts, axis=0)
        cosine = sums / np.sqrt(DIMENSIONS * np.maximum(number, 1))[:, None]
        best = cosine.argmax(axis=1)
        share = 1 / np.exp(SHARPNESS * (cosine - cosine.max(axis=1, keepdims=True))).sum(axis=1)
        return [(self.labels[b], float(s)) if n > 0 else (UNDETERMINED, 0.0) for b, s, n in zip(best, share, letter, strict=True)]


def held_out(divisor: int, rest: int) -> Column:
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % divisor == rest


def predict(docs: DataFrame, profiles: Profiles) -> DataFrame:
    """doc_id, lang_pred and score (0 to 1) of every whole text.

    Null texts and texts without a letter are `und` with score 0; equal texts get equal results; with nothing
    learned all are `und`; an empty table gives an empty one; other columns are not read. Ties go to the
    first language in order of name.
    """
    shared = docs.sparkSession.sparkContext.broadcast((profiles.labels, profiles.prototypes, profiles.table))

    def make():
        learned = Profiles.__new__(Profiles)
        learned.labels, learned.prototypes, learned.table = shared.value
        codes = letter_codes()

        def handle(part):
            got = learned.score([t or "" for t in part["text"]], codes)
            return {"doc_id": part["doc_id"], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]}

        return handle

    return map_texts(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text")), make, "doc_id bigint, lang_pred string, score double")


def identify(docs: DataFrame, divisor: int = 3, rest: int = 1) -> DataFrame:
    """Learns from the rows whose crc32(doc_id) mod `divisor` is not `rest`, and predicts all rows."""
    profiles = Profiles.learn(docs.where(F.coalesce(~held_out(divisor, rest), F.lit(True))))
    return predict(docs, profiles).select("doc_id", F.coalesce(held_out(divisor, rest), F.lit(False)).alias("held_out"), "lang_pred", "score")
