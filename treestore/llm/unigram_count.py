"""Token counts by a Viterbi pass that carries only the best score and its piece count.

The vocabulary is a list of (piece, score). Text is prepared as by a metaspace tokenizer: every space becomes the mark
U+2581, one is put in front, and segments begin at each mark. Within a segment an Aho-Corasick automaton lists all
vocabulary matches; dynamic programming goes over their end positions. Tie rules of the exact tokenizer: scores are added from left to
right, a later candidate replaces the best only if it is strictly greater, candidates come by rising start; a
character without a one-character piece gets an unknown piece at the lowest score less ten, neighbouring unknowns fuse,
and a fused unknown counts as its bytes where the vocabulary has byte pieces, else as one. Segments met before come from
a bounded cache.

Defined results: null and empty texts have no tokens and score 0.
"""

from __future__ import annotations

import math
import re

import ahocorasick
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import by_text

MODEL = "piece_bpe_32k.model"
MARK = "▁"
UNKNOWN_PENALTY = 10.0
CACHE_SEGMENTS = 150_000
SEGMENT = re.compile(f"{MARK}[^{MARK}]*|[^{MARK}]+")


class Counter:
    """Counts and scores the best pieces of segments."""

    def __init__(self, vocab: list[tuple[str, float]], byte_fallback: bool = True):
        self.vocab = dict(vocab)
        self.floor = min(self.vocab.values()) - UNKNOWN_PENALTY
        self.bytes = byte_fallback and all(f"<0x{b:02X}>" in self.vocab for b in range(256))
        self.machine = ahocorasick.Automaton()
        for piece, score in vocab:
            if piece:
                self.machine.add_word(piece, (len(piece), score))
        self.machine.make_automaton()
        self.single = {p for p in self.vocab if len(p) == 1}
        self.counts: dict[str, int] = {}
        self.scores: dict[str, float] = {}

    def segment(self, text: str) -> tuple[int, float]:
        """Piece count and score of the best path. Matches come by rising end, at one end the longest first, which is by rising start."""
        if not self.single.issuperset(text):
            return self.with_unknown(text)
        n = len(text)
        best, count = [0.0] + [-math.inf] * n, [0] * (n + 1)
        for last, (length, score) in self.machine.iter(text):
            start = last + 1 - length
            s = best[start] + score
            if s > best[last + 1]:
                best[last + 1], count[last + 1] = s, count[start] + 1
        return count[n], best[n]

    def with_unknown(self, text: str) -> tuple[int, float]:
        """The same where characters without a piece occur. State per end position: score, count, whether it ends in an unknown."""
        n = len(text)
        ends: list[list[tuple[int, float]]] = [[] for _ in range(n)]
        for last, (length, score) in self.machine.iter(text):
            ends[last].append((length, score))
        best: list[tuple[float, int, bool]] = [(0.0, 0, False)]
        for last in range(n):
            top, single = None, False
            for length, score in ends[last]:
                single |= length == 1
                s, c, _ = best[last + 1 - length]
                if top is None or s + score > top[0]:
                    top = (s + score, c + 1, False)
            if not single:
                s, c, fused = best[last]
                if top is None or s + self.floor > top[0]:
                    more = len(text[last].encode("utf-8", "replace")) if self.bytes else int(not fused)
                    top = (s + self.floor, c + more, True)
            best.append(top)
        return best[n][1], best[n][0]

    def forget(self) -> None:
        self.counts.clear()
        self.scores.clear()

    def text(self, text: str | None) -> tuple[int, float]:
        if not text:
            return 0, 0.0
        text = text.replace(" ", MARK)
        parts = SEGMENT.findall(text if text[0] == MARK else MARK + text)
        if len(self.counts) > CACHE_SEGMENTS:
            self.forget()
        for part in set(parts).difference(self.counts):
            self.counts[part], self.scores[part] = self.segment(part)
        return sum(map(self.counts.__getitem__, parts)), sum(map(self.scores.__getitem__, parts))


def load_pieces(path: str) -> list[tuple[str, float]]:
    """Pieces and scores of a sentencepiece model, in id order."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    return [(model.id_to_piece(i), model.get_score(i)) for i in range(model.get_piece_size())]


_counters: dict[str, Counter] = {}


def counter_for(path: str) -> Counter:
    if path not in _counters:
        _counters[path] = Counter(load_pieces(path))
    return _counters[path]


def count_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, score, n_chars_seen; path is that of the model on the executors."""
    kind = docs.schema[id_col].dataType.simpleString()

    def work(texts: list) -> dict:
        made = [counter_for(path).text(t) for t in texts]
        return {"n_tokens": [m[0] for m in made], "score": [m[1] for m in made], "n_chars_seen": [len(t or "") for t in texts]}

    schema = f"doc_id {kind}, n_tokens bigint, score double, n_chars_seen bigint"
    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), schema, work, done=lambda: counter_for(path).forget())


def query(spark, sf_dir: str) -> DataFrame:
    from treestore import _tokenizer_assets as public

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return count_tokens(docs, public.path(MODEL))
