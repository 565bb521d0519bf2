"""Quality classifier: nearest-neighbour voting among labelled latent-semantic vectors.

A text's terms are hashed byte trigrams, trigrams of character classes, and buckets of how often words repeat. Logarithmic counts,
weighted by inverse document frequency in the labelled sample, are projected on the sample's leading singular directions. The
labelled vectors are broadcast; every text's cosine with all of them is computed in blocks, and the
labels of the `NEIGHBOURS` nearest vote by a power of their similarity.

The sample holds about `SAMPLE` labelled rows, chosen by a hash of the id (all where there are fewer), whatever
the table's size; so the broadcast is at most some 2 MB.

Defined results: null is the empty text, which has terms of its own and is scored like any other; without labels every score
is 0.5; several labels of one id count as their mean, of several texts of a labelled id the least is learned from; rows equally near
at the edge of the neighbours are taken in an order that numpy fixes; texts of any length are counted whole, a megabyte at a time; repeated
rows are each scored; an empty table gives an empty result; other columns, whatever their names, are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import by_text, crc_mod, materialize

SAMPLE, DIRECTIONS, NEIGHBOURS, POWER, SEED = 4096, 64, 25, 8, 11
#: Hashed terms: byte trigrams, class trigrams, buckets.
BYTE_TERMS, CLASS_TERMS, BUCKETS = 2048, 1920, 128
TERMS = BYTE_TERMS + CLASS_TERMS + BUCKETS
#: Texts whose vectors are compared at once.
BLOCK = 256
THRESHOLD = 0.7
#: Bytes of a text that are counted at once.
PIECE = 1 << 20
SPACE = re.compile(rb"[ \t-\r]")


def _classes() -> np.ndarray:
    """Bytes to character classes: letters by case, digits, bytes beyond ASCII; others stay themselves."""
    out = np.arange(256)
    out[65:91], out[97:123], out[48:58], out[128:] = 65, 97, 48, 200
    return out.astype(np.uint64)


CLASSES = _classes()


def hashed(b: np.ndarray, n: int) -> np.ndarray:
    key = (b[:-2] << np.uint64(16)) | (b[1:-1] << np.uint64(8)) | b[2:]
    return ((key * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)) % np.uint64(n)


def pieces(data: bytes, size: int = PIECE) -> Iterator[bytes]:
    """A text in pieces that end at white space where there is some."""
    at = 0
    while at < len(data):
        cut = SPACE.search(data, at + size)
        to = cut.start() if cut else len(data)
        yield data[at:to]
        at = to


def terms(text: str | None) -> np.ndarray:
    """Logarithmic term counts, scaled to unit length in each of the three groups; long texts are counted piece by piece."""
    data = b"  " + (text or "").encode("utf-8", "replace") + b"  "
    first, second = np.zeros(BYTE_TERMS, np.int64), np.zeros(CLASS_TERMS, np.int64)
    for at in range(0, len(data) - 2, PIECE):
        b = np.frombuffer(data, np.uint8, min(PIECE + 2, len(data) - at), at).astype(np.uint64)
        first += np.bincount(hashed(b, BYTE_TERMS).astype(np.int64), minlength=BYTE_TERMS)
        second += np.bincount(hashed(CLASSES[b], CLASS_TERMS).astype(np.int64), minlength=CLASS_TERMS)
    out = np.zeros(TERMS, np.float32)
    out[:BYTE_TERMS], out[BYTE_TERMS:-BUCKETS] = first, second
    np.log1p(out, out=out)
    for part in (out[:BYTE_TERMS], out[BYTE_TERMS:-BUCKETS]):
        part /= np.sqrt(float(part @ part)) or 1.0
    n, distinct = repeats(data.lower())
    expected = min(1.0, 3 / np.sqrt(max(1, n)))  # longer texts repeat more
    out[TERMS - BUCKETS + int(min(63, 32 * distinct / expected))] = 0.5
    out[TERMS - 64 + int(min(63, 4 * np.log1p(n)))] = 0.1
    return out


def repeats(data: bytes) -> tuple[int, float]:
    """Number of words, and the share of distinct ones."""
    if len(data) <= PIECE:
        words = data.split()
        return len(words), len(set(words)) / len(words) if words else 0.0
    n, seen = 0, []
    for piece in pieces(data):
        words = piece.split()
        n += len(words)
        seen.append(np.fromiter(map(xxhash.xxh64_intdigest, set(words)), np.uint64))
    return n, len(np.unique(np.concatenate(seen))) / n if n else 0.0


class Voter:
    """Labelled vectors and the way to score others."""

    def __init__(self, matrix: np.ndarray, labels: np.ndarray, seed: int = SEED):
        present = (matrix > 0).sum(axis=0)
        self.weight = np.log((1 + len(matrix)) / (1 + present)).astype(np.float32) + 1
        self.labels = labels.astype(np.float64)
        self.basis = directions(matrix * self.weight, DIRECTIONS, seed)
        self.vectors = unit(matrix * self.weight @ self.basis)

    def score(self, matrix: np.ndarray) -> np.ndarray:
        near = min(NEIGHBOURS, len(self.labels))
        if not near:
            return np.full(len(matrix), 0.5)
        vectors = unit((matrix * self.weight) @ self.basis)
        out = np.empty(len(matrix))
        for at in range(0, len(matrix), BLOCK):
            like = vectors[at : at + BLOCK] @ self.vectors.T
            best = np.argpartition(-like, near - 1, axis=1)[:, :near]
            vote = np.maximum(np.take_along_axis(like, best, axis=1), 1e-3).astype(np.float64) ** POWER
            out[at : at + BLOCK] = (vote * self.labels[best]).sum(axis=1) / vote.sum(axis=1)
        return np.clip(out, 0, 1)


def unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.sqrt((x * x).sum(axis=1, keepdims=True)), 1e-12)


def directions(x: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Leading right singular vectors by a randomised range finder."""
    rng = np.random.default_rng(seed)
    q = rng.normal(size=(x.shape[1], min(k + 16, x.shape[1]))).astype(np.float32)
    for _ in range(4):
        q = np.linalg.qr(x.T @ (x @ q))[0]
    _, _, v = np.linalg.svd(x @ q, full_matrices=False)
    return (q @ v[:k].T).astype(np.float32)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Voter:
    """Learn from labelled rows whose id's crc32 modulo 4 is not 2."""
    pool = labels.where(labels[label_col].isNotNull() & labels[id_col].isNotNull() & (crc_mod(labels[id_col], 4) != 2))
    pool = pool.groupBy(pool[id_col].alias("lid")).agg(F.avg(label_col).alias("label"))
    rate = min(1.0, SAMPLE / max(1, pool.count()))
    chance = F.shiftrightunsigned(F.xxhash64("lid", F.lit("sample")), 11) / F.lit(float(1 << 53))
    pool = materialize(pool.where(chance < rate), "labelled")
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).join(F.broadcast(pool), F.col("id") == F.col("lid"))
    rows = rows.groupBy("id").agg(F.first("label").alias("label"), F.min("text").alias("text"))  # one text of each id, however often it is repeated
    packed = by_text(rows.select("id", "label", "text"), f"id {docs.schema[id_col].dataType.simpleString()}, label double, terms binary", lambda texts: {"terms": [pack(terms(t)) for t in texts]})
    held = sorted((r["id"], bytes(r["terms"]), r["label"]) for r in packed.collect())
    matrix = np.stack([unpack(t) for _, t, _ in held]) if held else np.zeros((0, TERMS), np.float32)
    return Voter(matrix, np.array([label for _, _, label in held])) if held else Nobody()


class Nobody(Voter):
    """No labels: everything scores one half."""

    def __init__(self):
        self.labels = np.zeros(0)


def pack(vector: np.ndarray) -> bytes:
    at = np.flatnonzero(vector).astype(np.uint16)
    return at.tobytes() + vector[at].tobytes()


def unpack(data: bytes) -> np.ndarray:
    n = len(data) // 6
    out = np.zeros(TERMS, np.float32)
    out[np.frombuffer(data[: 2 * n], np.uint16)] = np.frombuffer(data[2 * n :], np.float32)
    return out


def score(docs: DataFrame, voter: Voter, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted."""
    kind = docs.schema[id_col].dataType.simpleString()
    shared = docs.sparkSession.sparkContext.broadcast(voter)

    def work(texts: list) -> dict:
        made = [shared.value.score(np.stack([terms(t) for t in texts[at : at + BLOCK]])) for at in range(0, len(texts), BLOCK)]
        scores = np.concatenate(made)
        return {"score": scores.tolist(), "predicted": (scores >= THRESHOLD).astype(int).tolist()}

    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(crc_mod(F.col(id_col), 4) == 2, F.lit(False)).alias("held_out"), F.col(text_col))
    return by_text(rows, f"doc_id {kind}, held_out boolean, score double, predicted int", work)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    return score(docs, fit(docs, labels))
