"""The ten operators on a small fixture of hard cases: nulls, empty and long texts, ties, repeated rows, extra columns."""

import hashlib
import random
import re
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from treestore.llm import bpe, langid, licenses, line_dedup, media, mixing, near_dup, quality_knn, quality_rules, unigram_count

SPACE = " \t\n\x0b\x0c\r"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, words string, row string, h long"


def texts():
    rng = random.Random(4)
    vocabulary = ["alpha", "beta", "Gamma", "délta", "ÉPS", "zeta", "eta", "theta.", "#$%", "one two"]
    out = [None, "", " \t\n ", "x", "one two", "\n\n", "Same line\nother", "same LINE \nother", "A b c a B c", "no break space"]
    out += [" ".join(rng.choice(vocabulary) for _ in range(rng.randint(1, 120))) for _ in range(60)]
    out += ["Shared boilerplate line.\n" + " ".join(rng.choice(vocabulary) for _ in range(40)) for _ in range(12)]
    base = [rng.choice(vocabulary) + str(rng.randint(0, 99)) for _ in range(400)]
    for k in range(6):
        near = list(base)
        near[k * 3] += "q"
        out.append(" ".join(near))
    return [*out, " ".join(base), " ".join(base), "long " * 30_000, "\U0001f600 é́ 'll 12345 !!"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(k, t, ["en", "fr", None][k % 3], ["a", "b", None, "é"][k % 4], len(t or ""), "w", "r", 1) for k, t in enumerate(texts())]
    rows += [rows[12], rows[12], rows[0], (None, "null id text", None, "a", 3, None, None, None)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def rows_by_id(df, docs):
    """Result rows next to the texts, for ids that occur once."""
    text = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
    got = df.collect()
    assert len(got) == docs.count()
    return [(r, text[r["doc_id"]]) for r in got]


# quality rules


def measures(text):
    w = words(text)
    grams = Counter(zip(w, w[1:], w[2:]))
    covered = {p for i, g in enumerate(zip(w, w[1:], w[2:])) if grams[g] > 1 for p in (i, i + 1, i + 2)}
    lines = [x for x in (text or "").split("\n") if x.strip(SPACE)]
    return (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered))


def test_quality_rules(docs, empty):
    out = quality_rules.judge(docs)
    for r, text in rows_by_id(out.select("row.doc_id", *quality_rules.MEASURES, "base_failed", "kept"), docs):
        assert tuple(r[1:6]) == measures(text)
        assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
        assert not (r["base_failed"] and r["kept"])
    kept = quality_rules.keep_good(docs)
    assert kept.columns == docs.columns and kept.count() == out.where("kept").count() > 0
    assert quality_rules.keep_good(empty).count() == 0


def test_host_verdicts(spark):
    rows = [("bad", k < 90) for k in range(100)] + [("good", k < 1) for k in range(500)] + [(None, False)] * 3
    rows += [(f"plain{j}", k < 30) for j in range(10) for k in range(100)]
    v = {r["host"]: r for r in quality_rules.host_verdicts(spark.createDataFrame(rows, "host string, failed boolean")).collect()}
    assert v["bad"]["distrusted"] and not v["bad"]["trusted"] and v["good"]["trusted"] and v[None]["n"] == 3
    assert 0.5 < v["bad"]["rate"] < 0.9 and 0 < v[None]["rate"] < v["bad"]["rate"]


def test_prior_takes_sampling_off():
    """Hosts that differ by chance only give no verdict; hosts drawn from a beta prior give back its correlation."""
    rng = np.random.default_rng(5)
    sums = lambda n, f: quality_rules.prior(n.sum(), f.sum(), (f * f / n).sum(), (n * n).sum(), len(n))
    n = rng.integers(50, 2000, 4000).astype(float)
    assert sums(n, rng.binomial(n.astype(int), 0.2).astype(float))[1] < 2e-4
    mean, rho = sums(n, rng.binomial(n.astype(int), rng.beta(2, 8, len(n))).astype(float))
    assert abs(mean - 0.2) < 0.01 and abs(rho - 1 / 11) < 0.01
    assert quality_rules.prior(0.0, 0.0, 0.0, 0.0, 0) == (0.0, 1e-6) and sums(n[:1], n[:1] / 2)[1] == 1e-6


# line de-duplication


def brute_lines(all_texts, least):
    key = lambda line: line.strip(SPACE).translate({c: c + 32 for c in range(65, 91)})
    seen = Counter(k for t in all_texts for k in {key(x) for x in (t or "").split("\n")} if k)
    return lambda t: "\n".join(x for x in (t or "").split("\n") if not key(x) or seen[key(x)] < least)


@pytest.mark.parametrize("most", [-1, 100_000])
@pytest.mark.parametrize("least", [2, 10])
def test_line_dedup(docs, most, least):
    keep = brute_lines([r["text"] for r in docs.select("text").collect()], least)
    out = line_dedup.drop_frequent_lines(docs, min_docs=least, most_broadcast=most)
    dropped = 0
    for r, text in rows_by_id(out.select("row.doc_id", "kept_text", "n_lines", "n_dropped"), docs):
        lines = (text or "").split("\n")
        want = keep(text)
        left = len(lines) - r["n_dropped"]
        assert r["kept_text"] == want and r["n_lines"] == len(lines) and left == (len(want.split("\n")) if left else 0)
        dropped += r["n_dropped"]
    assert dropped > 0


def test_line_dedup_empty(empty):
    assert line_dedup.drop_frequent_lines(empty).count() == 0


def test_line_runs_by_batches(spark):
    """Many small batches, through compactions, count like one."""
    runs = line_dedup.LineRuns(spark, min_docs=3)
    for k in range(7):
        runs.add(spark.createDataFrame([(f"x\ny{k % 3}\nz{k}",)], "text string"))
        assert sum(1 << level for level, run in enumerate(runs.levels) if run) == k + 1
    assert runs.frequent().count() == 2


def test_line_runs_merge_without_shuffle(spark):
    """A batch meets the runs in sort-merge anti-joins whose sides are read in bucket and sort order."""
    import contextlib
    import io

    runs = line_dedup.LineRuns(spark, min_docs=2)
    for k in range(3):
        runs.add(spark.createDataFrame([(f"a{j}\nb{k}",) for j in range(50)], "text string"))
    assert len(runs.runs) == 2
    batch = line_dedup.Run(line_dedup.counted(spark.createDataFrame([("a1\nc",)], "text string")), runs.buckets)
    with line_dedup.sorted_buckets(spark), contextlib.redirect_stdout(io.StringIO()) as out:
        runs.fresh(batch).explain()
    plan = out.getvalue()
    assert plan.count("SortMergeJoin") == 2 and plan.count("LeftAnti") == 2 and "Exchange" not in plan and "Sort [" not in plan
    assert spark.conf.get("spark.sql.legacy.bucketedTableScan.outputOrdering") == "false"
    batch.drop()


def test_line_batches_of_text_ids(spark, docs):
    """Ids that are no integers are sliced by hash, and no row is lost."""
    named = docs.withColumn("doc_id", F.concat(F.lit("d"), F.coalesce(F.col("doc_id").cast("string"), F.lit("?"))))
    parts = line_dedup.slices(named, "doc_id", 4)
    assert len(parts) == 4 and sum(p.count() for p in parts) == docs.count() and sum(p.count() > 0 for p in parts) > 2
    a = line_dedup.drop_frequent_lines(named, min_docs=3).selectExpr("kept_text", "n_dropped")
    assert a.exceptAll(line_dedup.drop_frequent_lines(docs, min_docs=3).selectExpr("kept_text", "n_dropped")).count() == 0


# near duplicates


def brute_fingerprint(text):
    import xxhash

    w = (text or "").translate({c: c + 32 for c in range(65, 91)})
    w = words(w)
    if not w:
        return 0
    grams = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)]
    counts = [0] * 64
    for g in grams:
        h = xxhash.xxh64(g.encode(), seed=42).intdigest()
        for b in range(64):
            counts[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * counts[b] > len(grams))


def brute_components(prints):
    ids = list(prints)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in ids:
        for b in ids:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 2:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: find(i) for i in ids}


def jaccard(a, b):
    return len(a & b) / len(a | b) if a | b else 0.0


def shingle_set(text):
    w = [x.lower() for x in words(text)]
    return {" ".join(w[i : i + 5]) for i in range(len(w) - 4)} or ({" ".join(w)} if w else set())


def grouped(text):
    """The smallest id of each group, by all pairs."""
    prints = {i: near_dup.fingerprint(t, 5) for i, t in text.items()}
    sets = {i: shingle_set(t) for i, t in text.items()}
    root = {i: i for i in text}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in text:
        for b in text:
            if a < b and ((prints[a] ^ prints[b]).bit_count() <= 2 or jaccard(sets[a], sets[b]) >= 0.8):
                x, y = sorted((top(a), top(b)))
                root[y] = x
    return {top(i) for i in text}


def test_near_dup(docs, empty):
    known = docs.where("doc_id is not null")
    text = {r["doc_id"]: r["text"] for r in known.select("doc_id", "text").collect()}
    prints = {i: brute_fingerprint(t) for i, t in text.items() if len(t or "") < 10_000}
    long = {i: near_dup.fingerprint(t) for i, t in text.items() if i not in prints}
    want = brute_components(prints | long)
    for r in near_dup.near_duplicates(docs).collect():
        if r["doc_id"] is not None:
            assert int(r["fingerprint"], 16) == (prints | long)[r["doc_id"]] and r["component_id"] == want[r["doc_id"]]
    kept = near_dup.keep_first(docs)
    assert kept.columns == docs.columns
    assert sorted(r["doc_id"] for r in kept.where("doc_id is not null").collect()) == sorted(grouped(text))
    assert near_dup.near_duplicates(empty).count() == 0 and near_dup.keep_first(empty).count() == 0


def test_ball_links_random(spark):
    rng = random.Random(9)
    centres = [rng.getrandbits(64) for _ in range(40)]
    prints = {}
    for c in centres:
        for _ in range(rng.randint(1, 5)):
            x = c
            for _ in range(rng.randint(0, 2)):
                x ^= 1 << rng.randrange(64)
            prints[len(prints)] = x
    df = spark.createDataFrame([(i, near_dup.signed(x)) for i, x in prints.items()], "doc_id long, fp long")
    got = {r["cfp"]: r["component_id"] for r in near_dup.classes(df).collect()}
    assert {i: got[near_dup.signed(x)] for i, x in prints.items()} == brute_components(prints)


def test_components_of_a_path(spark):
    n = 60
    edges = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(100, 101)], "u long, v long")
    got = {r["node"]: r["root"] for r in near_dup.components(edges).collect()}
    assert got == {i: 0 for i in range(n + 1)} | {100: 100, 101: 100}


# mixing


def test_targets():
    assert mixing.targets([100, 100, 100], [3, 1, 2]) == [Fraction(200), Fraction(250, 3), Fraction(500, 3)]
    assert mixing.targets([], []) == [] and mixing.targets([0, 0], [3, 1]) == [0, 0]
    assert sum(mixing.targets([10, 1000, 5], [3, 1, 2])) == Fraction(3, 2) * 1015


@pytest.mark.parametrize("n", [1, 2, 3, 7, 64, 1000])
def test_permutation(n):
    x, full, key = np.arange(n), np.full(n, n), np.full(n, 12345)
    y = mixing.permute(x, full, key)
    assert sorted(y) == list(range(n)) and (mixing.unpermute(y, full, key) == x).all()
    if n > 60:
        assert (mixing.permute(x, full, key + 1) != y).any()


@pytest.mark.parametrize(("size", "goal"), [(1, 1), (1, 2), (1000, 700), (1000, 2000), (129, 130), (128, 1), (500, 777), (0, 0)])
def test_slots_reach_the_goal(size, goal):
    import pandas as pd

    count, _ = mixing.slots_for(size, goal, 128, 3, 7)
    if not count:
        assert goal == 0
        return
    rows = mixing.slot_rows(pd.DataFrame({"shard": [0], "sid": [3], "first": [0], "n": [count], "size": [size], "goal": [goal]}), 128, 7)
    assert rows["take"].sum() == goal and rows["take"].min() > 0 and rows.groupby("idx").size().max() <= -(-goal // size)


def test_plan_covers_quotas():
    sizes, goals = [5000, 80_000, 300], [9000, 60_000, 600]
    rows = mixing.plan(sizes, goals, 128, 25, 1)
    assert len({r[0] for r in rows}) == 25
    for k in range(3):
        mine = sorted((first, n) for _, s, first, n in rows if s == k)
        assert mine[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(mine, mine[1:]))
        assert sum(n for _, n in mine) == mixing.slots_for(sizes[k], goals[k], 128, k, 1)[0]


def test_mixing(docs, empty):
    rows = mixing.taken(docs).collect()
    assert len(rows) == docs.count()
    text = {r["doc_id"]: (r["text"], r["source"]) for r in docs.collect()}
    size, got, target = Counter(), Counter(), {}
    for r in rows:
        t, s = text[r["doc_id"]]
        assert r["size"] == len(words(t)) and r["taken"] <= 2 * r["size"]
        size[s] += r["size"]
        got[s] += r["taken"]
        target[s] = r["target"], r["source_size"]
    order = sorted(size, key=lambda s: (s is None, s or ""))
    want = mixing.targets([size[s] for s in order], [[3, 1, 2][k % 3] for k in range(len(order))])
    for s, t in zip(order, want):
        assert abs(target[s][0] - t) < 1e-6 and target[s][1] == size[s] and abs(got[s] - t) <= 1
    assert sorted(rows, key=repr) == sorted(mixing.taken(docs).collect(), key=repr)
    mixed = mixing.mixed_documents(docs)
    assert mixed.columns == docs.columns
    by_id = Counter()
    for r in mixed.collect():
        by_id[r["doc_id"]] += len(words(r["text"]))
        assert not Counter(words(r["text"])) - Counter(words(text[r["doc_id"]][0]))
    want_by_id = Counter()
    for r in rows:
        want_by_id[r["doc_id"]] += r["taken"]
    assert by_id == +want_by_id
    assert mixing.taken(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0


# tokens


@pytest.fixture(scope="module")
def public():
    return pytest.importorskip("treestore._tokenizer_assets")


def odd_texts():
    r = random.Random(5)
    return [t or "" for t in texts()] + ["a" * 3000, "".join(chr(r.randint(32, 0x2FFF)) for _ in range(4000)), "".join(r.choice("abeinrst ") for _ in range(5000))] + ["aaaa" * k for k in range(1, 60)]


def test_bpe(spark, docs, empty, public):
    import tiktoken

    ranks = bpe.load_ranks(public.path(bpe.VOCABULARY))
    theirs = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})
    ours = bpe.Encoder(ranks, public.PATTERN)
    cases = odd_texts()
    made = ours.encode(cases)
    assert made == [theirs.encode_ordinary(t) for t in cases]
    assert [ours.decode(i) for i in made] == [t.encode() for t in cases]
    tokens = bpe.encode(docs, public.path(bpe.VOCABULARY), public.PATTERN)
    for r, text in rows_by_id(tokens, docs):
        ids = theirs.encode_ordinary(text or "")
        assert r["ids"] == ids and r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256((text or "").encode()).hexdigest()
    for r, text in rows_by_id(bpe.decode(tokens, public.path(bpe.VOCABULARY), public.PATTERN), docs):
        assert bytes(r["bytes"]) == (text or "").encode()
    assert bpe.encode(empty, public.path(bpe.VOCABULARY), public.PATTERN).count() == 0


def test_bpe_lower_rank_arises():
    """A merge may make a lower rank possible in its word; the greedy order then takes that first."""
    import tiktoken

    ranks = {bytes([b]): b for b in range(256)} | {b"bc": 300, b"abc": 260, b"cd": 310, b"bcd": 320, b"aa": 330, b"aaa": 325}
    theirs = tiktoken.Encoding("tiny", pat_str=r"[a-z]+|.", mergeable_ranks=ranks, special_tokens={})
    r, ours = random.Random(1), bpe.Encoder(ranks, r"[a-z]+|.")
    cases = ["".join(r.choice("abcd") for _ in range(r.randint(1, 30))) for _ in range(2000)]
    assert ours.encode(cases) == [theirs.encode_ordinary(t) for t in cases]


def test_unigram_counts(docs, empty, public):
    import tokenizers

    vocabulary = unigram_count.load_pieces(public.path(unigram_count.MODEL))
    theirs = tokenizers.Tokenizer(tokenizers.models.Unigram(vocabulary, unk_id=0, byte_fallback=True))
    theirs.pre_tokenizer = tokenizers.pre_tokenizers.Metaspace()
    ours = unigram_count.Counter(vocabulary)
    for t in odd_texts():
        assert ours.text(t)[0] == len(theirs.encode(t, add_special_tokens=False).ids), t[:40]
    for r, text in rows_by_id(unigram_count.count_tokens(docs, public.path(unigram_count.MODEL)), docs):
        assert (r["n_tokens"], r["score"]) == ours.text(text)
    assert unigram_count.count_tokens(empty, public.path(unigram_count.MODEL)).count() == 0


def test_unigram_ties():
    """Equal scores: the earlier start, so the longer last piece, stays."""
    c = unigram_count.Counter([("▁", 0.0), ("a", -1.0), ("b", -1.0), ("ab", -2.0), ("▁a", -1.0)], byte_fallback=False)
    assert c.text("ab") == (2, -2.0) and c.text("aab") == (2, -3.0) and c.text("zz") == (2, -24.0)


# licences


def brute_phrases(text):
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
    hits = []
    for phrase, label in licenses.BASE_PHRASES.items():
        p = phrase.split()
        hits += [(i, label) for i in range(len(w) - len(p) + 1) if w[i : i + len(p)] == p]
    return len(w), hits


CASES = ["MIT License", "the mit-license; MIT\nLICENSE", "GNU General Public License and Apache License", "CC-BY-NC 4.0", "cc by cc by cc by", "smit license", "// SPDX-License-Identifier: (MIT OR Apache-2.0) AND GPL-2.0-only WITH Classpath-exception-2.0", "SPDX-License-Identifier: MIT OR", None, "", "été mit license été"]
CASES += ["License: MIT OR Apache-2.0\nnext line", '{"license": "BSD-3-Clause"}', "license = Unlicense", "SPDX-License-Identifier: MIT. See the LICENSE file for details", "licence: see file", "License: Foo-1.0 AND MIT", "license: (mit or gpl-3.0", "license: mit and see the docs", "<!-- SPDX-License-Identifier: LGPL-2.1+ --> license: (mpl-2.0)/isc) cc0", "license\n: mit", "license: mit with x and (cc-by-sa-4.0 or bsd)"]
# longest complete prefix, labels, value
EXPRESSIONS = [
    ("mit or apache-2.0 and gpl-2.0 with x", ["mit", "apache-2.0", "gpl-2.0", "x", "with", "and", "or"], {"mit", "apache", "gpl"}, 0.95),
    ("mit or gpl-3.0", ["mit", "gpl-3.0", "or"], {"mit", "gpl"}, 0.95),
    ("mit and gpl-3.0-only", ["mit", "gpl-3.0-only", "and"], {"mit", "gpl"}, 0.4),
    ("(mit or gpl-2.0) and cc-by-nc-4.0", ["mit", "gpl-2.0", "or", "cc-by-nc-4.0", "and"], {"mit", "gpl", "cc-by-nc"}, 0.1),
    ("gpl-2.0 with classpath-exception-2.0", ["gpl-2.0", "classpath-exception-2.0", "with"], {"gpl"}, 0.7),
    ("mit or", ["mit"], {"mit"}, 0.95),
    ("mit. see the license file", ["mit"], {"mit"}, 0.95),
    ("mit and foo-1.0", ["mit", "foo-1.0", "and"], {"mit"}, 0.0),
    ("mit and see the docs", ["mit"], {"mit"}, 0.95),
    ("mit)", ["mit"], {"mit"}, 0.95),
    ("mit/apache-2.0", ["mit", "apache-2.0", "or"], {"mit", "apache"}, 0.95),
    ("and mit", [], set(), 0.0),
    ("(mit", [], set(), 0.0),
    ("()", [], set(), 0.0),
    ("see file", [], set(), 0.0),
    ("foo-1.0", ["foo-1.0"], set(), 0.0),
    ("mit -->", ["mit"], {"mit"}, 0.95),
]


def brute_scan(text):
    """Labels and score by naive phrase search, and by trying every prefix of a tagged line on a recursive descent parser."""
    low = (text or "").translate({c: c + 32 for c in range(65, 91)})
    spans = list(re.finditer(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low))
    w = [m[0] for m in spans]
    at = lambda phrase: [i for i in range(len(w)) if w[i : i + len(phrase.split())] == phrase.split()]
    labels = {x for p, x in (licenses.BASE_PHRASES | licenses.MORE_PHRASES).items() if at(p)}
    values = [licenses.FREEDOM[x] for x in labels]

    def parsed(words):
        """(labels, value), or None if the words are no expression."""
        place = 0

        def peek():
            return words[place] if place < len(words) else None

        def take():
            nonlocal place
            place += 1
            return words[place - 1]

        def one():
            if peek() == "(":
                take()
                out = chain("or")
                if peek() != ")":
                    raise ValueError
                take()
            else:
                name = peek()
                if name is None or name in ("and", "or", "with", ")") or not (licenses.label_of(name) or re.search(r"[0-9-]", name)):
                    raise ValueError
                take()
                label = licenses.label_of(name)
                out = ({label}, licenses.FREEDOM[label]) if label else (set(), 0.0)
            while peek() == "with":
                take()
                if peek() in (None, "and", "or", "with", "(", ")"):
                    raise ValueError
                take()
                out = (out[0], (1 + out[1]) / 2 if out[0] else 0.0)
            return out

        def chain(op):
            inner = one if op == "and" else lambda: chain("and")
            out = inner()
            while peek() == op:
                take()
                b = inner()
                out = (out[0] | b[0], (max if op == "or" else min)(out[1], b[1]))
            return out

        try:
            out = chain("or")
        except ValueError:
            return None
        return out if place == len(words) else None

    ends = sorted({spans[i + len(t.split()) - 1].end() for t in licenses.TAGS for i in at(t)})
    for end in ends:
        if opens := re.match(r"[\"']?[ \t]*[:=][ \t]*[\"']?([^\n]*)", low[end:]):
            line, toks = opens[1], []
            while m := re.match(r"[ \t]*(\(|\)|/|[a-z0-9](?:[a-z0-9.+\-]*[a-z0-9+])?)", line):
                toks.append("or" if m[1] == "/" else m[1])
                line = line[m.end() :]
            whole = [p for k in range(len(toks), 0, -1) if (p := parsed(toks[:k]))]
            if whole and whole[0][0]:
                labels |= whole[0][0]
                values.append(whole[0][1])
    return ",".join(sorted(labels)), min(values, default=0.0)


@pytest.mark.parametrize("text", CASES)
def test_license_scan(text):
    got = licenses.scan(text)
    n, hits = brute_phrases(text)
    starts = [i for i, _ in hits]
    assert (got["n_words"], got["n_base"]) == (n, len(hits))
    assert (got["first_word"], got["last_word"]) == ((min(starts), max(starts)) if hits else (None, None))
    assert got["base_labels"] == ",".join(sorted({x for _, x in hits}))
    assert set(got["base_labels"].split(",")) - {""} <= set(got["labels"].split(",")) and 0 <= got["score"] <= 1
    assert (got["labels"], got["score"]) == brute_scan(text)


@pytest.mark.parametrize(("text", "postfix", "labels", "value"), EXPRESSIONS)
def test_expressions(text, postfix, labels, value):
    assert licenses.to_postfix(licenses.tokens(text)) == postfix
    assert licenses.evaluate(postfix) == (labels, pytest.approx(value))


def test_license_random():
    """Random lines of expression tokens, prose and tags, against brute force."""
    r = random.Random(12)
    parts = ["mit", "MIT", "GPL-2.0-only", "apache-2.0", "or", "AND", "with", "(", ")", "foo-1.0", "see", "License:", "SPDX-License-Identifier:", "\n", "licence =", "cc by", "mit license", "all rights reserved", "/", ","]
    for _ in range(3000):
        text = " ".join(r.choice(parts) for _ in range(r.randint(1, 14)))
        got = licenses.scan(text)
        assert (got["labels"], got["score"]) == brute_scan(text), text


def test_license_table(spark, docs, empty):
    """The whole table against brute force, with notices and expressions among its texts."""
    more = docs.sparkSession.createDataFrame([(1000 + k, t, None, None, 0, None, None, None) for k, t in enumerate(CASES)], docs.schema)
    both = docs.where("doc_id is not null").union(more)
    labelled = 0
    for r, text in rows_by_id(licenses.scan_licenses(both), both):
        n, hits = brute_phrases(text)
        assert (r["n_words"], r["n_base"], r["base_labels"]) == (n, len(hits), ",".join(sorted({x for _, x in hits})))
        assert (r["labels"], r["score"]) == brute_scan(text)
        labelled += bool(r["labels"])
    assert labelled > 15
    assert licenses.scan_licenses(empty).count() == 0


# media


@pytest.mark.parametrize("n", [0, 1, 63, 64, 65, 4096, 4097, 70_000])
def test_media_round_trip(n):
    raw = random.Random(n).randbytes(n)
    payload = raw + bytes(-n % 64 or (0 if n else 64))
    stored = media.store(payload)
    back, frames = media.load(stored)
    assert back == payload and media.parse(stored).cols == 64 and all(f.shape[1] == 64 for f in frames)


def test_media_frame_by_plain_decoder():
    x = np.frombuffer(random.Random(1).randbytes(64 * 9), np.uint8).reshape(9, 64)
    data = media.encode_frame(x)
    frame, tables, _ = media.read_frame(data)
    assert (media.undo(media.plain_differences(frame.scan, tables[0], x.size).reshape(x.shape), 1) == x).all()
    assert (media.decode_frame(data) == x).all()


def test_media_baseline_frame():
    """A flat baseline DCT block: difference 20 of quantum 8 is a level 20 above 128."""
    dht = lambda cls, sym: media.segment(0xC4, bytes([cls, 1] + [0] * 15 + [sym]))
    bits = "0" + "10100" + "0"
    scan = int(bits + "1" * (-len(bits) % 8), 2).to_bytes(1, "big")
    head = b"\xff\xd8" + media.segment(0xDB, bytes([0] + [8] * 64)) + media.segment(0xC0, bytes([8, 0, 8, 0, 8, 1, 1, 0x11, 0])) + dht(0x00, 5) + dht(0x10, 0)
    data = head + media.segment(0xDA, bytes([1, 1, 0, 0, 63, 0])) + scan + b"\xff\xd9"
    assert (media.decode_frame(data) == 148).all()
    assert media.ZIGZAG[:10] == [0, 1, 8, 16, 9, 2, 3, 10, 17, 24]


def test_shots_and_clips(spark):
    dark, light = np.full((64, 64), 10, np.uint8), np.full((64, 64), 240, np.uint8)
    frames = [dark] * 5 + [light] * 7 + [dark] * 3
    assert media.shots(frames)[0] == [(0, 4), (5, 11), (12, 14)]
    file = media.write_avi([media.encode_frame(f) for f in frames], 64, 64, "rows=0")
    no_index = file[: file.rindex(b"idx1")]
    no_index = b"RIFF" + (len(no_index) - 8).to_bytes(4, "little") + no_index[8:]
    df = spark.createDataFrame([(1, bytearray(file)), (2, bytearray(no_index)), (3, bytearray(file[:200])), (4, None)], "doc_id long, media binary")
    got = {}
    for r in media.clips(df).collect():
        got.setdefault(r["doc_id"], []).append(r)
    for k in (1, 2):
        assert [(r["first_frame"], r["last_frame"], r["start_ms"], r["end_ms"]) for r in got[k]] == [(0, 4, 0.0, 200.0), (5, 11, 200.0, 480.0), (12, 14, 480.0, 600.0)]
    assert got[3][0]["error"] and got[4][0]["error"]


def test_media_table(docs, empty):
    for r, text in rows_by_id(media.digests(docs), docs):
        raw = (text or "").encode()
        payload = raw + bytes(-len(raw) % 64 or (0 if raw else 64))
        assert (r["n_bytes"], r["payload_bytes"]) == (len(raw), len(payload))
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-64:])
    files = {r["doc_id"]: bytes(r["media"]) for r in media.stored(docs).collect()}
    assert media.load(files[5])[0] == texts()[5].encode() + bytes(62)
    assert media.digests(empty).count() == 0


# learned models


def test_language(spark, small, docs, empty):
    table = spark.read.parquet(f"{small}/documents.parquet")
    net = langid.fit(table)
    out = langid.identify(table, net).join(table.select("doc_id", "lang"), "doc_id")
    held = out.where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in held) > 0.95 * len(held) > 0
    for r, text in rows_by_id(langid.identify(docs, net), docs):
        assert (r["lang_pred"] == "und") == (not any(c.isalpha() for c in text or "")) and 0 <= r["score"] <= 1
        assert r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)
    nobody = langid.fit(empty)
    assert {r["lang_pred"] for r in langid.identify(docs, nobody).collect()} == {"und"} and langid.identify(empty, net).count() == 0


def test_language_windows():
    """Folded tables give the plain convolution, whole texts are covered."""
    net = langid.train([langid.picked(t) for t in ["the cat sat", "le chat noir"] * 20], ["en", "fr"] * 20)
    w = langid.windows_of(b"abc" * 100)
    assert w.shape == (3, langid.WINDOW) and bytes(w.ravel()[:300]) == b"abc" * 100
    pooled = langid.responses(w, net, net.folded())
    plain = [max(sum(t[j][row[p + j]][f] for j in range(len(t))) for p in range(langid.WINDOW - len(t) + 1)) for row in w[:1] for t in net.tables for f in range(langid.FILTERS)]
    assert np.allclose(pooled[0], plain, atol=1e-4)


def test_quality(spark, small, docs, empty):
    table, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    voter = quality_knn.fit(table, labels)
    rows = quality_knn.score(table, voter).join(labels, "doc_id").where("quality is not null").collect()
    assert sum(r["predicted"] == r["quality"] for r in rows) > 0.9 * len(rows)
    for r, _ in rows_by_id(quality_knn.score(docs, voter), docs):
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7)
    assert {r["score"] for r in quality_knn.score(docs, quality_knn.fit(empty, labels)).collect()} == {0.5}


def test_quality_learns_from_allowed_rows_only(spark, small):
    table, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    flipped = labels.withColumn("quality", F.when(held, 1 - F.col("quality")).otherwise(F.col("quality")))
    a, b = quality_knn.fit(table, labels), quality_knn.fit(table, flipped)
    assert (a.labels == b.labels).all() and np.allclose(a.vectors, b.vectors)


def test_terms_piece_by_piece(monkeypatch):
    """Terms and fingerprints of a text do not depend on the pieces it is read in."""
    r = random.Random(3)
    cases = [" ".join(r.choice(["alpha", "Beta", "é", "x"]) + str(r.randint(0, 9)) for _ in range(n)) for n in (0, 1, 2, 3, 4, 50, 400)] + ["y" * 500, " \n " * 90]
    whole = [(quality_knn.terms(t), near_dup.fingerprint(t), near_dup.fingerprint(t, 5)) for t in cases]
    for size in (1, 7, 64):
        monkeypatch.setattr(quality_knn, "PIECE", size)
        monkeypatch.setattr(near_dup, "PIECE", size)
        for t, (vector, three, five) in zip(cases, whole):
            assert np.allclose(quality_knn.terms(t), vector) and (near_dup.fingerprint(t), near_dup.fingerprint(t, 5)) == (three, five)
    assert [near_dup.fingerprint(t) for t in cases] == [brute_fingerprint(t) for t in cases]


def test_quality_of_repeated_rows(spark, small):
    """Repeats of a labelled row do not reach the driver."""
    table, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    twice = table.union(table).union(table)
    a, b = quality_knn.fit(table, labels), quality_knn.fit(twice, labels)
    assert (a.labels == b.labels).all() and np.allclose(a.vectors, b.vectors)


def test_exact_neighbours():
    rng = np.random.default_rng(0)
    matrix = np.abs(rng.normal(size=(80, quality_knn.TERMS))).astype(np.float32)
    voter = quality_knn.Voter(matrix, (np.arange(80) % 2).astype(float))
    like = quality_knn.unit(matrix * voter.weight @ voter.basis) @ voter.vectors.T
    for k, row in enumerate(like):
        best = np.argsort(-row)[: quality_knn.NEIGHBOURS]
        vote = np.maximum(row[best], 1e-3).astype(float) ** quality_knn.POWER
        assert abs(voter.score(matrix)[k] - (vote * voter.labels[best]).sum() / vote.sum()) < 1e-4
