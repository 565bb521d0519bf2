"""Every stage of the pipeline on what the stage before kept, against brute force."""

from collections import Counter

import pytest

from treestore.llm import mixing, near_dup, quality_rules

corpus_pipeline = pytest.importorskip("corpus_pipeline")
from test_operators import brute_lines, grouped, measures, words  # noqa: E402

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


@pytest.fixture(scope="module")
def stages(spark, small, tmp_path_factory):
    """Rows of documents and of each stage's result, written and read again."""
    docs = spark.read.parquet(f"{small}/documents.parquet")
    out = [docs.collect()]
    for name, stage in corpus_pipeline.STAGES:
        path = str(tmp_path_factory.mktemp("stages") / name)
        made = stage(spark, docs, small)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert made.columns == COLUMNS
        made.write.parquet(path)
        docs = spark.read.parquet(path)
        out.append(docs.collect())
    return out


def test_names_and_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_dup", "source_mixing", "bpe_encode"]


def test_quality(stages):
    def soft(text, strict=1):
        n, chars, symbols, lines, _ = measures(text)
        capitals = sum(c.isupper() for c in text)
        return (20 * strict * symbols > chars) + (10 * strict * lines > n) + (chars < 2 * n or chars > 15 * n) + (2 * strict * capitals > chars)

    def base(text):
        n, _, _, _, repeated = measures(text)
        return n < 50 or 100 * repeated > 50 * n

    rows = stages[0]
    failed = {r["doc_id"]: base(r["text"]) or soft(r["text"]) > 0 for r in rows}
    hosts, bad = Counter(r["source"] for r in rows), Counter(r["source"] for r in rows if failed[r["doc_id"]])
    n, f = len(rows), sum(bad.values())
    mean, rho = quality_rules.prior(n, f, sum(bad[h] ** 2 / hosts[h] for h in hosts), sum(v * v for v in hosts.values()), len(hosts))
    away = ((bad[h] + mean * (1 / rho - 1)) / (hosts[h] + 1 / rho - 1) - mean for h in hosts)
    verdict = {h: 0 if rho <= 1e-6 else (d > 0) - (d < 0) if abs(d) > (mean * (1 - mean) * rho) ** 0.5 else 0 for h, d in zip(hosts, away)}
    passed = {0: lambda t: not soft(t), -1: lambda t: soft(t) <= 1, 1: lambda t: not soft(t, 2)}
    want = {r["doc_id"] for r in rows if not base(r["text"]) and passed[verdict[r["source"]]](r["text"])}
    assert {r["doc_id"] for r in stages[1]} == want and 0 < len(want) < n
    assert set(stages[1]) <= set(rows)


def test_lines(stages):
    clean = brute_lines([r["text"] for r in stages[1]], 10)
    want = {(r["doc_id"], clean(r["text"]), r["lang"], r["source"], len(clean(r["text"]))) for r in stages[1]}
    assert {tuple(r) for r in stages[2]} == want and len(stages[2]) == len(stages[1])


def test_near(stages):
    want = grouped({r["doc_id"]: r["text"] for r in stages[2]})
    assert sorted(r["doc_id"] for r in stages[3]) == sorted(want) and set(stages[3]) <= set(stages[2])


def test_near_copies_beyond_the_radius(spark):
    """Copies with a few words changed, in and out of a large group that shares every band, and texts that share a passage only."""
    import random

    rng = random.Random(5)
    vocabulary = [f"w{k}" for k in range(3000)]
    passage = [rng.choice(vocabulary) for _ in range(60)]
    text = {}
    for k in range(40):
        base = [rng.choice(vocabulary) for _ in range(160)]
        text[10 * k] = " ".join(base)
        for m, changes in enumerate((1, 2, 3, 4, 12)):
            other = list(base)
            for at in rng.sample(range(160), changes):
                other[at] = "changed"
            text[10 * k + m + 1] = " ".join(other)
        text[10 * k + 8] = " ".join(passage + base[:5] + [rng.choice(vocabulary) for _ in range(100)])
    base = [rng.choice(vocabulary) for _ in range(120)]
    for k in range(300):
        text[1000 + k] = " ".join(base[: k % 110] + [f"only{k}"] + base[k % 110 + 1 :])
    text |= {2000: None, 2001: "", 2002: "one two", 2003: "One two", 2004: "one two three"}
    rows = [(i, t, "x") for i, t in text.items()] + [(None, "one two", "x"), (1000, text[1000], "y")]
    kept = near_dup.keep_first(spark.createDataFrame(rows, "doc_id long, text string, fp string"))
    got = [r["doc_id"] for r in kept.collect()]
    assert kept.columns == ["doc_id", "text", "fp"] and got.count(None) == 1
    assert sorted(i for i in got if i is not None) == sorted(grouped(text))
    assert 1000 in got and sum(1000 <= i < 2000 for i in got if i is not None) == 1


def test_mix(stages):
    text = {r["doc_id"]: r["text"] for r in stages[3]}
    size, got, repeats = Counter(), Counter(), Counter()
    for r in stages[3]:
        size[r["source"]] += len(words(r["text"]))
    for r in stages[4]:
        got[r["source"]] += len(words(r["text"]))
        repeats[r["doc_id"]] += len(words(r["text"]))
        assert not Counter(words(r["text"])) - Counter(words(text[r["doc_id"]])) and r["n_chars"] == len(r["text"])
    order = sorted(size)
    goals = mixing.targets([size[s] for s in order], [(3, 1, 2)[k % 3] for k in range(len(order))])
    assert all(abs(got[s] - t) <= 1 for s, t in zip(order, goals))
    assert all(n <= 2 * len(words(text[i])) for i, n in repeats.items())


def test_tokens(stages):
    public, tiktoken = pytest.importorskip("treestore._tokenizer_assets"), pytest.importorskip("tiktoken")
    from treestore.llm import bpe

    ranks = bpe.load_ranks(public.path(bpe.VOCABULARY))
    theirs = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = Counter((r["doc_id"], tuple(theirs.encode_ordinary(r["text"]))) for r in stages[4])
    assert Counter((r["doc_id"], tuple(r["ids"])) for r in stages[5]) == want


def test_run_equals_the_stages(spark, small, stages):
    key = lambda r: (r["doc_id"], r["ids_sha256"])
    assert sorted(map(key, corpus_pipeline.run(spark, small).collect())) == sorted(map(key, stages[5]))
