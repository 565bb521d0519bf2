"""Verdicts that change documents."""

from treestore.llm import quality_rules


def test_both_host_verdicts_change_documents(spark):
    """One soft failure passes at an outlying good host only; a document near a limit fails at an outlying bad host only."""
    clean = " ".join(f"word{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(80))
    chars = len(clean.replace(" ", ""))
    soft = clean + " #" * (chars // 20 + 5)
    near = clean + " #" * (chars // 30)
    short = "few words"
    shares = {"good": (300, 6), "bad": (300, 135)} | {f"plain{k}": (300, 60) for k in range(20)}
    rows = []
    for host, (n, bad) in shares.items():
        rows += [(f"{host}-{k}", short if k < bad else clean, host) for k in range(n)] + [(f"{host}-soft", soft, host), (f"{host}-near", near, host)]
    docs = spark.createDataFrame(rows, "doc_id string, text string, source string")
    out = {r["doc_id"]: r for r in quality_rules.judge(docs, keep=["doc_id"]).select("row.doc_id", "base_failed", "n_soft", "kept", "trusted", "distrusted").collect()}
    assert {d.rsplit("-", 1)[0] for d, r in out.items() if r["trusted"]} == {"good"}
    assert {d.rsplit("-", 1)[0] for d, r in out.items() if r["distrusted"]} == {"bad"}
    for host in shares:
        assert out[f"{host}-soft"]["n_soft"] == 1 and out[f"{host}-near"]["n_soft"] == 0
        assert out[f"{host}-soft"]["kept"] == (host == "good") and out[f"{host}-near"]["kept"] == (host != "bad")
    alone = {r["doc_id"]: r["kept"] for r in quality_rules.judge(docs, keep=["doc_id"], away=1e9).select("row.doc_id", "kept").collect()}
    assert {d for d in out if out[d]["kept"] != alone[d]} == {"good-soft", "bad-near"}
    kept = quality_rules.keep_good(docs)
    assert kept.columns == docs.columns and kept.count() == sum(r["kept"] for r in out.values())


def test_single_texts_are_shuffled_once(spark):
    """Only rows alike in id, text and source are numbered by a window, before the join, and all rows come out."""
    from treestore.llm import mixing

    rows = [(k, f"w{k} " * (5 + k % 7), "en", f"s{k % 3}", 1) for k in range(60)] + [(7, "same words here", "en", "s1", 1)] * 4
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    out = mixing.mixed_documents(docs)
    lines = out._jdf.queryExecution().optimizedPlan().toString().split("\n")
    at = next(k for k, x in enumerate(lines) if x.strip(" :+-").startswith("Union"))
    column = lines[at + 1].index(":-")
    end = next(k for k in range(at + 2, len(lines)) if lines[k][column : column + 2] == "+-")
    assert not any("Window" in x for x in lines[at:end]) and any("Window" in x for x in lines[end:])
    words = {r["doc_id"]: r["taken"] for r in mixing.taken(docs).groupBy("doc_id").agg({"taken": "sum"}).withColumnRenamed("sum(taken)", "taken").collect()}
    got = {}
    for r in out.collect():
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + len(r["text"].split())
    assert got == {k: n for k, n in words.items() if n}
