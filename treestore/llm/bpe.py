"""Byte-level BPE by replaying merges over all distinct words of a run of texts.

Words that are tokens themselves are answered by the vocabulary. A run of texts is cut into words by the vocabulary's pattern. All distinct words become linked lists of
symbols, and an inverted index maps the rank of each mergeable pair to the positions where it can be applied. Ranks are
taken from a heap; applying one touches only the neighbours of its positions, which enter the index under their own
ranks. Within a word the order is that of the usual greedy encoder: lowest rank first, leftmost on ties; when a merge
makes a lower rank possible in its word, the word's later positions wait until that rank has been applied. Encoded words
stay in a bounded cache.

The index spans a run of RUN_BYTES and what the cache keeps, not the whole corpus: to bring ids back from a table of the corpus's distinct
words, every pair of document and word would be shuffled, some four times the input (see the README).

Defined results: null is encoded as the empty text, which has no ids; special tokens are never recognised; a text longer than a run
is a run of its own; repeated rows are each encoded; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from array import array
from bisect import bisect_right

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import by_text

VOCABULARY = "byte_bpe_multi_50k.tiktoken"
#: Words kept between runs; beyond it the cache starts anew.
CACHE_WORDS = 250_000
#: Bytes of text whose new words are merged together.
RUN_BYTES = 5_000_000


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


SHIFT = 24
#: Ranks with at least so many places on average (over the last PACE ranks) are applied to all places at once.
BULK, PACE = 12, 64


class Pairs:
    """Pairs of token ids whose concatenation is a token: as a dictionary, and by left and by right id."""

    def __init__(self, ranks: dict[bytes, int]):
        self.rank: dict[int, int] = {}
        for token, r in ranks.items():
            for cut in range(1, len(token)):
                a, b = ranks.get(token[:cut]), ranks.get(token[cut:])
                if a is not None and b is not None:
                    self.rank[a << SHIFT | b] = r
        keys = np.array(sorted(self.rank), np.int64)
        made = np.array([self.rank[k] for k in keys.tolist()], np.int32)
        left, right = (keys >> SHIFT).astype(np.int32), (keys & ((1 << SHIFT) - 1)).astype(np.int32)
        n = max(ranks.values()) + 1
        by_right = np.argsort(right, kind="stable")
        self.after = (np.searchsorted(left, np.arange(n + 1)), right, made)
        self.before = (np.searchsorted(right[by_right], np.arange(n + 1)), left[by_right], made[by_right])
        self.scratch = np.full(n, -1, np.int32)
        self.bytes = np.array([ranks[bytes([b])] for b in range(256)], np.int32)
        self.first = np.array([self.rank.get(int(a) << SHIFT | int(b), -1) for a in self.bytes for b in self.bytes], np.int32)

    def look(self, side: tuple, r: int, others: np.ndarray) -> np.ndarray:
        """Ranks of the pairs of r with many ids on one side of it, -1 for none."""
        at, ids, made = side
        a, b = at[r], at[r + 1]
        if a == b:
            return np.full(len(others), -1, np.int32)
        self.scratch[ids[a:b]] = made[a:b]
        out = self.scratch[others]
        self.scratch[ids[a:b]] = -1
        return out


def replay(words: list[bytes], ranks: dict[bytes, int], pairs: Pairs) -> list[list[int]]:
    """Token ids of each word (none empty), from merging all words together in rank order.

    All words lie in one symbol array; `after` and `before` link the living symbols of a word. Ranks with many places
    are applied to arrays, the rest to lists.
    """
    flat = np.frombuffer(b"".join(words), np.uint8)
    ends = np.cumsum([len(w) for w in words])
    starts = [0, *ends.tolist()]
    n = len(flat)
    symbols = pairs.bytes[flat]
    after, before = np.arange(1, n + 1, dtype=np.int32), np.arange(-1, n - 1, dtype=np.int32)
    after[ends - 1] = -1
    before[np.r_[0, ends[:-1]]] = -1
    # rank of the pair that starts at each symbol, -1 for none; an index entry counts only while it agrees
    rank = np.append(pairs.first[flat[:-1].astype(np.int32) << 8 | flat[1:]], np.int32(-1))
    rank[after < 0] = -1
    index: dict[int, list] = {}
    heap: list[int] = []
    enter(index, heap, np.flatnonzero(rank >= 0), rank)
    done, count = 0, PACE * BULK
    while heap and count >= PACE * BULK:
        for _ in range(PACE):
            if not heap:
                break
            r = heapq.heappop(heap)
            at = index.pop(r)
            at = np.concatenate(at) if len(at) > 1 else at[0]
            at = np.unique(at[rank[at] == r])
            done += len(at)
            if len(at) and not bulk(r, at, symbols, after, before, rank, index, heap, pairs):
                break  # this rank waits for the lists
        else:
            count, done = done, 0
            continue
        break
    word_of = np.repeat(np.arange(len(words), dtype=np.int32), np.diff(starts))
    open_words = np.zeros(len(words), bool)
    open_words[word_of[rank >= 0]] = True
    out = split(symbols, (symbols >= 0) & ~open_words[word_of], word_of, len(words))
    rest = np.flatnonzero((symbols >= 0) & open_words[word_of])
    if len(rest):
        numbers, places = np.unique(word_of[rest], return_index=True)
        made = one_by_one([*places.tolist(), len(rest)], pairs.rank, symbols[rest].tolist(), rank[rest])
        for w, ids in zip(numbers.tolist(), made, strict=True):
            out[w] = ids
    return [[ranks[w]] if w in ranks else ids for w, ids in zip(words, out, strict=True)]


def split(symbols: np.ndarray, chosen: np.ndarray, word_of: np.ndarray, n: int) -> list[list[int]]:
    """Chosen symbols of each word."""
    edges = np.searchsorted(word_of[chosen], np.arange(n + 1)).tolist()
    flat = symbols[chosen].tolist()
    return [flat[a:b] for a, b in zip(edges, edges[1:], strict=False)]


def enter(index: dict[int, list], heap: list[int], at: np.ndarray, rank: np.ndarray) -> None:
    """Add places to the index under their ranks."""
    held = rank[at]
    order = np.argsort(held, kind="stable")
    at, held = at[order], held[order]
    edges = np.flatnonzero(held[1:] != held[:-1]) + 1
    for q, part in zip(held[np.r_[0, edges]].tolist() if len(held) else [], np.split(at, edges), strict=False):
        if q in index:
            index[q].append(part)
        else:
            index[q] = [part]
            heapq.heappush(heap, q)


def bulk(r: int, at: np.ndarray, symbols, after, before, rank, index, heap, pairs: Pairs) -> bool:
    """Apply a rank to all its places, of overlapping ones to the first; False, and nothing done, where a lower rank would arise."""
    mid = after[at]
    clash = np.flatnonzero(mid[:-1] == at[1:])
    if len(clash):
        keep = np.ones(len(at), bool)
        for k in clash.tolist():
            keep[k + 1] = not keep[k]
        at, mid = at[keep], mid[keep]
    right, left = after[mid], before[at]
    has_right, has_left = right >= 0, left >= 0
    to_right, to_left = right[has_right], left[has_left]
    for side, others in ((pairs.after, symbols[to_right]), (pairs.before, symbols[to_left])):
        q = pairs.look(side, r, others)
        if ((q >= 0) & (q < r)).any():
            return False
    double = pairs.rank.get(r << SHIFT | r, -1)
    if 0 <= double < r:
        return False
    symbols[at], rank[at], rank[mid], symbols[mid], after[at] = r, -1, -1, -1, right
    before[to_right] = at[has_right]
    rank[at[has_right]] = pairs.look(pairs.after, r, symbols[to_right])
    fresh = before[at]
    fresh = fresh[fresh >= 0]
    fresh = fresh[symbols[fresh] != r]
    rank[fresh] = pairs.look(pairs.before, r, symbols[fresh])
    near = np.concatenate([at, fresh])
    enter(index, heap, near[rank[near] >= 0], rank)
    return True


def one_by_one(starts: list[int], get_rank: dict[int, int], symbols: list[int], ranks: np.ndarray) -> list[list[int]]:
    """The remaining merges of living symbols, on lists, place by place; starts has the words' edges."""
    n, index = len(symbols), {}
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    for a, b in zip(starts, starts[1:], strict=False):
        before[a], after[b - 1] = -1, -1
    rank = ranks.tolist()
    for i in np.flatnonzero(ranks >= 0).tolist():
        if rank[i] in index:
            index[rank[i]].append(i)
        else:
            index[rank[i]] = [i]
    heap = sorted(index)
    get, held, push = get_rank.get, index.get, heapq.heappush
    while heap:
        r = heapq.heappop(heap)
        waits, barred = [], -1
        for i in sorted(set(index.pop(r))):
            if rank[i] != r:
                continue
            if i < barred:
                waits.append(i)
                continue
            j = after[i]
            k, h = after[j], before[i]
            symbols[i], symbols[j], after[i], rank[j] = r, -1, k, -1
            if k >= 0:
                before[k] = i
                rank[i] = q = get(r << SHIFT | symbols[k], -1)
                if q >= 0:
                    entry = held(q)
                    if entry is None:
                        index[q] = [i]
                        push(heap, q)
                    else:
                        entry.append(i)
                    if q < r:  # the rest of this word waits for the lower rank
                        barred = starts[bisect_right(starts, i)]
            else:
                rank[i] = -1
            if h >= 0:
                rank[h] = q = get(symbols[h] << SHIFT | r, -1)
                if q >= 0:
                    entry = held(q)
                    if entry is None:
                        index[q] = [h]
                        push(heap, q)
                    else:
                        entry.append(h)
                    if q < r:
                        barred = starts[bisect_right(starts, i)]
        if waits:
            if r not in index:
                push(heap, r)
            index.setdefault(r, []).extend(waits)
    return [[s for s in symbols[a:b] if s >= 0] for a, b in zip(starts, starts[1:], strict=False)]


class Encoder:
    """Encodes runs of texts; words met before come from the cache, as packed ids and as text."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.pairs, self.pattern = ranks, Pairs(ranks), regex.compile(pattern)
        top = max(ranks.values()) + 1
        self.bytes_of, self.names = [b""] * top, [str(i) for i in range(top)]
        for b, i in ranks.items():
            self.bytes_of[i] = b
        self.packed: dict[str, bytes] = {}
        self.spelled: dict[str, str] = {}

    def words(self, texts: list) -> list[list[str]]:
        """Words of each text; all of them can be looked up afterwards."""
        one: dict[str, str] = {}  # equal words share one string
        cut = []
        for t in texts:
            found = self.pattern.findall(t) if t else []
            cut.append(list(map(one.setdefault, found, found)))
        if len(self.packed) > CACHE_WORDS:
            self.forget()
        new = [w for w in one if w not in self.packed]
        name = self.names.__getitem__
        if new:
            for word, ids in zip(new, replay([w.encode("utf-8", "replace") for w in new], self.ranks, self.pairs), strict=True):
                self.packed[word] = array("i", ids).tobytes()
                self.spelled[word] = ",".join(map(name, ids))
        return cut

    def forget(self) -> None:
        self.packed.clear()
        self.spelled.clear()

    def ids(self, words: list[str]) -> np.ndarray:
        return np.frombuffer(b"".join(map(self.packed.__getitem__, words)), np.int32)

    def encode(self, texts: list) -> list[list[int]]:
        return [self.ids(words).tolist() for words in self.words(texts)]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


def digests(encoder: Encoder, texts: list, with_ids: bool = False) -> dict:
    """Per text: number of ids, hash of the ids, hash of the bytes that the ids decode to."""
    counts, hashes, back, all_ids = [], [], [], []
    spelled = encoder.spelled.__getitem__
    for words in encoder.words(texts):
        ids = encoder.ids(words)
        counts.append(len(ids))
        hashes.append(hashlib.sha256(",".join(map(spelled, words)).encode()).hexdigest())
        back.append(hashlib.sha256(encoder.decode(ids.tolist())).hexdigest())
        if with_ids:
            all_ids.append(ids)
    return {"n_tokens": counts, "ids_sha256": hashes, "decoded_sha256": back} | ({"ids": all_ids} if with_ids else {})


_encoders: dict[tuple[str, str], Encoder] = {}


def encoder_for(path: str, pattern: str) -> Encoder:
    """One encoder for each Python worker and vocabulary."""
    if (path, pattern) not in _encoders:
        _encoders[path, pattern] = Encoder(load_ranks(path), pattern)
    return _encoders[path, pattern]


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, if asked for, ids; path is that of the ranks on the executors."""
    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"doc_id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    work = lambda texts: digests(encoder_for(path, pattern), texts, with_ids)
    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), schema, work, RUN_BYTES, lambda: encoder_for(path, pattern).forget())


def decode(tokens: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, ids) back to (doc_id, bytes)."""
    kind = tokens.schema["doc_id"].dataType.simpleString()
    work = lambda ids: {"bytes": [encoder_for(path, pattern).decode(x or []) for x in ids]}
    return by_text(tokens.select("doc_id", "ids"), f"doc_id {kind}, bytes binary", work)


def query(spark, sf_dir: str) -> DataFrame:
    from treestore import _tokenizer_assets as public

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode(docs, public.path(VOCABULARY), public.PATTERN, with_ids=False)
