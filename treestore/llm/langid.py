"""Language identification by a byte convolutional network.

Filters of several widths slide over a fixed-length window of bytes, each is pooled to its maximum, a rectifier and a dense
layer follow, softmax gives the languages. Filters act on bytes one-hot, so a filter is a table per position and
a width-w response is a sum of w table entries; for prediction, tables of two neighbouring positions are merged into tables over
byte pairs. A text is cut into as many windows as it needs, the last padded by zero bytes; windows' log-probabilities are
averaged by their bytes.

Training uses numpy on the driver: about `PER_LANGUAGE` documents of each language, chosen by a hash of the id (all of them
where there are fewer), up to `PER_DOCUMENT` windows each. That bound does not depend on the table's size.

Defined results: `und` with score 0 where a text is null or has no letter, or where nothing could be learned;
a text shorter than a window is one padded window.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import by_text, crc_mod, materialize

WINDOW, WIDTHS, FILTERS = 128, (2, 3, 4), 8
PER_LANGUAGE, PER_DOCUMENT = 500, 4
EPOCHS, BATCH, RATE, SEED = 6, 128, 0.01, 7
#: Windows that are scored at once.
BLOCK = 512


@dataclass
class Network:
    languages: list[str]
    tables: list[np.ndarray]  # for each width: (width, 256, filters)
    bias: np.ndarray  # (all filters,)
    dense: np.ndarray  # (all filters, languages)
    offset: np.ndarray  # (languages,)

    def folded(self) -> list[list[np.ndarray]]:
        """For each width the tables over byte pairs, and one over single bytes for an odd rest."""
        out = []
        for t in self.tables:
            w = len(t)
            pairs = [(t[k][:, None, :] + t[k + 1][None, :, :]).reshape(65536, -1) for k in range(0, w - 1, 2)]
            out.append(pairs + ([t[-1]] if w % 2 else []))
        return out


def windows_of(data: bytes, size: int = WINDOW) -> np.ndarray:
    padded = data + bytes(-len(data) % size or (0 if data else size))
    return np.frombuffer(padded, np.uint8).reshape(-1, size)


def responses(windows: np.ndarray, net: Network, folded) -> np.ndarray:
    """Pooled filter outputs before the bias: (windows, all filters)."""
    flat = np.ascontiguousarray(windows.T)  # (position, window)
    pair = flat[:-1].astype(np.int32) << 8 | flat[1:]
    out = []
    for tables in folded:
        single = tables[-1].shape[0] == 256
        width = 2 * len(tables) - single
        n = len(flat) - width + 1
        total = None
        for k, table in enumerate(tables):
            at = 2 * k
            got = table[(flat if len(table) == 256 else pair)[at : at + n]]
            total = got if total is None else np.add(total, got, out=total)
        out.append(total.max(axis=0))
    return np.concatenate(out, axis=1)


def log_softmax(x: np.ndarray) -> np.ndarray:
    x = x - x.max(axis=1, keepdims=True)
    return x - np.log(np.exp(x).sum(axis=1, keepdims=True))


def classify(net: Network, texts: list, folded=None) -> tuple[list[str], list[float]]:
    folded = folded or net.folded()
    known = [bool(net.languages) and t is not None and any(c.isalpha() for c in t) for t in texts]
    langs, scores = ["und"] * len(texts), [0.0] * len(texts)
    held: list[tuple[int, np.ndarray, np.ndarray]] = []
    for k, text in enumerate(texts):
        if known[k]:
            data = text.encode("utf-8", "replace")
            w = windows_of(data)
            weight = np.full(len(w), WINDOW, np.float64)
            weight[-1] = len(data) - WINDOW * (len(w) - 1)
            held.append((k, w, weight))
    if not held:
        return langs, scores
    windows = np.concatenate([w for _, w, _ in held])
    logs = np.empty((len(windows), len(net.languages)))
    for at in range(0, len(windows), BLOCK):
        pooled = np.maximum(responses(windows[at : at + BLOCK], net, folded) + net.bias, 0)
        logs[at : at + BLOCK] = log_softmax(pooled @ net.dense + net.offset)
    weights = np.concatenate([x for _, _, x in held])
    begin = np.cumsum([0] + [len(w) for _, w, _ in held[:-1]])
    mean = np.add.reduceat(logs * weights[:, None], begin) / np.add.reduceat(weights, begin)[:, None]
    chance = np.exp(log_softmax(mean))
    for (k, _, _), p in zip(held, chance, strict=True):
        langs[k], scores[k] = net.languages[int(p.argmax())], float(min(1.0, p.max()))
    return langs, scores


def picked(text: str | None) -> bytes:
    """Up to PER_DOCUMENT windows from anywhere in a text, chosen by its own hash; none of a text without letters."""
    if text is None or not any(c.isalpha() for c in text):
        return b""
    data = text.encode("utf-8", "replace")
    windows = windows_of(data)
    order = np.random.default_rng(zlib.crc32(data)).permutation(len(windows))
    return windows[order[:PER_DOCUMENT]].tobytes()


def train(samples: list[bytes], labels: list[str], seed: int = SEED) -> Network:
    """Adam on cross-entropy over the windows of each sample; languages weigh alike."""
    rng = np.random.default_rng(seed)
    languages = sorted(set(labels))
    windows, target = [], []
    for data, label in zip(samples, labels, strict=True):
        for window in np.frombuffer(data, np.uint8).reshape(-1, WINDOW).copy():
            if rng.random() < 0.3:  # short texts occur too
                window[rng.integers(8, WINDOW) :] = 0
            windows.append(window)
            target.append(languages.index(label))
    total = FILTERS * len(WIDTHS)
    net = Network(
        languages,
        [rng.normal(0, 0.1, (w, 256, FILTERS)).astype(np.float32) for w in WIDTHS],
        np.zeros(total, np.float32),
        rng.normal(0, 0.3, (total, len(languages))).astype(np.float32),
        np.zeros(len(languages), np.float32),
    )
    if len(languages) < 2:
        return net
    x, y = np.stack(windows), np.array(target)
    balance = len(y) / (len(languages) * np.bincount(y, minlength=len(languages)))
    params = [*net.tables, net.bias, net.dense, net.offset]
    first, second, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    for _ in range(EPOCHS):
        order = rng.permutation(len(x))
        for at in range(0, len(x), BATCH):
            part = order[at : at + BATCH]
            grads = gradients(net, x[part], y[part], balance[y[part]])
            step += 1
            for k, (p, g) in enumerate(zip(params, grads, strict=True)):
                first[k] += 0.1 * (g - first[k])
                second[k] += 0.001 * (g * g - second[k])
                p -= RATE * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return net


def gradients(net: Network, x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> list[np.ndarray]:
    """Of the mean weighted cross-entropy; through the pooling only the position of the maximum counts."""
    n, pooled, peaks = len(x), [], []
    for t in net.tables:
        w = len(t)
        out = sum(t[k][x[:, k : WINDOW - w + 1 + k]] for k in range(w))  # (n, positions, filters)
        peak = out.argmax(axis=1)
        peaks.append(peak)
        pooled.append(np.take_along_axis(out, peak[:, None, :], axis=1)[:, 0, :])
    raw = np.concatenate(pooled, axis=1) + net.bias
    hidden = np.maximum(raw, 0)
    d = np.exp(log_softmax(hidden @ net.dense + net.offset))
    d[np.arange(n), y] -= 1
    d *= weight[:, None] / n
    back = (d @ net.dense.T) * (raw > 0)
    tables = []
    for k, (t, peak) in enumerate(zip(net.tables, peaks, strict=True)):
        g, part = np.zeros_like(t), back[:, k * FILTERS : (k + 1) * FILTERS]
        rows, filters = np.arange(n)[:, None], np.broadcast_to(np.arange(FILTERS), peak.shape)
        for j in range(len(t)):
            np.add.at(g[j], (x[rows, peak + j], filters), part)
        tables.append(g)
    return [*tables, back.sum(axis=0), hidden.T @ d, d.sum(axis=0)]


def sample(docs: DataFrame, id_col: str, text_col: str, lang_col: str, most: int = PER_LANGUAGE) -> list:
    """(lang, id, windows) of about `most` rows of each language, by a hash of the id; the windows are cut out on the executors."""
    pool = docs.where(docs[lang_col].isNotNull() & docs[text_col].isNotNull() & (F.coalesce(crc_mod(docs[id_col], 5), F.lit(0)) != 0))
    counts = pool.groupBy(pool[lang_col].alias("l")).agg(F.count(F.lit(1)).alias("n"))
    rate = materialize(counts.select("l", F.least(F.lit(1.0), F.lit(float(most)) / F.col("n")).alias("rate")), "lang-rates")
    chance = F.shiftrightunsigned(F.xxhash64(pool[id_col], F.lit("sample")), 11) / F.lit(float(1 << 53))
    rows = pool.select(pool[id_col].alias("id"), pool[text_col].alias("t"), pool[lang_col].alias("l"), chance.alias("u")).join(rate, "l").where("u < rate")
    kinds = f"l {docs.schema[lang_col].dataType.simpleString()}, id {docs.schema[id_col].dataType.simpleString()}, windows binary"
    cut = by_text(rows.select("l", "id", "t"), kinds, lambda texts: {"windows": [picked(t) for t in texts]})
    return sorted((r["l"], r["id"], bytes(r["windows"])) for r in cut.collect() if r["windows"])


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Network:
    """Learn from rows whose id's crc32 modulo 5 is not 0."""
    rows = sample(docs, id_col, text_col, lang_col)
    return train([r[2] for r in rows], [r[0] for r in rows])


def identify(docs: DataFrame, net: Network, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, lang_pred, score."""
    kind = docs.schema[id_col].dataType.simpleString()
    folded: list = []

    def work(texts: list) -> dict:
        if not folded:
            folded.extend(net.folded())
        langs, scores = classify(net, texts, folded)
        return {"lang_pred": langs, "score": scores}

    rows = docs.select(F.col(id_col).alias("doc_id"), (F.coalesce(crc_mod(F.col(id_col), 5), F.lit(1)) == 0).alias("held_out"), F.col(text_col))
    return by_text(rows, f"doc_id {kind}, held_out boolean, lang_pred string, score double", work)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return identify(docs, fit(docs))
