"""Quality rules with host-level verdicts, in DataFrame functions only.

Each document gets word, symbol, line and repetition measures. Failures are added up by host (the source
column), a beta prior is fitted to the hosts' failure rates by moments (the spread that sampling alone would make is
taken off first), every host's rate is shrunk towards it, and the verdict of the host returns to its documents. Hosts are
measured against the fitted prior: one whose shrunk rate lies over `AWAY` standard deviations below the prior's mean is
trusted, and a document of it may fail one soft rule; one that lies as far above is distrusted, and a document of it may fail
none at half the limits; elsewhere a document may fail none.

Defined results: a null or blank text has no words, so it fails the base rule; null hosts form one host; hosts that do not
differ, or a single one, get no verdict; an empty table gives an empty result; repeated rows each count and get the same
verdict; texts of any length are measured whole; other columns, whatever their names, are carried in `row`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import bind, materialize, trimmed, words_of

MIN_WORDS = 50
SYMBOLS, CAPITALS = "[#*$%&|<>]", r"\p{Lu}"
#: Standard deviations of the fitted prior between its mean and the rates of trusted and distrusted hosts.
AWAY = 1.0
#: Limits of the correlation inside hosts, 1 / (1 + the prior's weight); at the lower one there is no verdict.
CORRELATION = (1e-6, 0.5)
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_capitals")


def repeated_words(words: Column) -> Column:
    """Words that lie in a 3-word window found at least twice among the windows of the row."""

    def covered(windows: Column) -> Column:
        at = F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i")))

        def same(runs: Column) -> Column:
            def twin(x: Column, i: Column) -> Column:
                before = F.when(i > 0, F.get(runs, i - 1)["h"] == x["h"])
                return F.coalesce(before, F.lit(False)) | F.coalesce(F.get(runs, i + 1)["h"] == x["h"], F.lit(False))

            return F.array_sort(F.transform(F.filter(runs, twin), lambda x: x["i"]))

        def width(starts: Column) -> Column:
            step = F.transform(starts, lambda p, i: F.least(F.lit(3), F.coalesce(F.get(starts, i + 1) - p, F.lit(3))))
            return F.aggregate(step, F.lit(0).cast("long"), lambda a, x: a + x)

        full = bind(bind(F.sort_array(at), same), width)
        return F.when(F.size(F.array_distinct(windows)) == F.size(windows), F.lit(0).cast("long")).otherwise(full)

    def windows(w: Column) -> Column:
        return F.transform(
            F.sequence(F.lit(0), F.size(w) - 3),
            lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)),
        )

    value = bind(words, lambda w: bind(windows(w), covered))
    return F.when(F.size(words) >= 3, value).otherwise(F.lit(0).cast("long"))


def measure(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs as one struct column `row`, and the six measures."""
    text = F.coalesce(F.col(f"row.{text_col}"), F.lit(""))
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"))
    rows = rows.select("row", words_of(F.col(f"row.{text_col}")).alias("words"))
    lines = F.filter(F.split(text, "\n", -1), lambda line: trimmed(line) != "")
    return rows.select(
        "row",
        F.size("words").cast("long").alias("n_words"),
        F.char_length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.regexp_count(text, F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        bind(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        repeated_words(F.col("words")).alias("n_repeat_words"),
        F.regexp_count(text, F.lit(CAPITALS)).cast("long").alias("n_capitals"),
    )


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def soft_failures(strict: int = 1) -> Column:
    """How many of the four soft rules a document fails: symbols, repeated lines, word length, capitals; the limits of shares are divided by strict."""
    symbols = 20 * strict * F.col("n_symbols") > F.col("word_chars")
    lines = 10 * strict * F.col("n_dup_lines") > F.col("n_words")
    length = (F.col("word_chars") < 2 * F.col("n_words")) | (F.col("word_chars") > 15 * F.col("n_words"))
    capitals = 2 * strict * F.col("n_capitals") > F.col("word_chars")
    return symbols.cast("int") + lines.cast("int") + length.cast("int") + capitals.cast("int")


def host_verdicts(judged: DataFrame, away: float = AWAY) -> DataFrame:
    """From rows (host, failed): host, n, f (failures), rate (shrunk), trusted, distrusted."""
    hosts = materialize(
        judged.groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("failed").cast("long")).alias("f")), "hosts"
    )
    n, f = F.col("n").cast("double"), F.col("f").cast("double")
    total = hosts.agg(F.sum(n).alias("n"), F.sum(f).alias("f"), F.sum(f * f / n).alias("s"), F.sum(n * n).alias("nn"), F.count(F.lit(1)).alias("k")).first()
    mean, rho = prior(total["n"] or 0.0, total["f"] or 0.0, total["s"] or 0.0, total["nn"] or 0.0, total["k"])
    weight, spread = 1 / rho - 1, (mean * (1 - mean) * rho) ** 0.5
    marked = hosts.withColumn("rate", (f + F.lit(mean * weight)) / (n + F.lit(weight)))
    sure = F.lit(rho > CORRELATION[0])
    return marked.withColumn("trusted", sure & (F.col("rate") < mean - away * spread)).withColumn("distrusted", sure & (F.col("rate") > mean + away * spread))


def prior(n: float, f: float, s: float, nn: float, k: int) -> tuple[float, float]:
    """Mean and inner correlation of a beta prior by moments, from k hosts' sizes n_i and failures f_i: the sums of n_i, f_i, f_i * f_i / n_i and n_i * n_i."""
    mean = f / n if n else 0.0
    chance = mean * (1 - mean)
    between, sampling = (1 - nn / (n * n), (k - 1) / n) if n else (0.0, 0.0)
    if chance <= 0 or between <= sampling:
        return mean, CORRELATION[0]
    rho = ((s / n - mean * mean) / chance - sampling) / (between - sampling)
    return mean, min(max(rho, CORRELATION[0]), CORRELATION[1])


def judge(docs: DataFrame, text_col: str = "text", host_col: str = "source", keep=None, away: float = AWAY) -> DataFrame:
    """row (struct of the columns in keep, default all), the measures, base_failed, n_soft, n_strict, trusted, distrusted, kept."""
    rows = measure(docs, text_col)
    row = F.col("row") if keep is None else F.struct(*[F.col(f"row.{c}") for c in keep]).alias("row")
    rows = materialize(
        rows.select(row, F.col(f"row.{host_col}").alias("host"), *MEASURES)
        .withColumn("base_failed", base_failed())
        .withColumn("n_soft", soft_failures())
        .withColumn("n_strict", soft_failures(2)),
        "measures",
    )
    failed = F.col("base_failed") | (F.col("n_soft") > 0)
    hosts = host_verdicts(rows.select("host", failed.alias("failed")), away)
    hosts = hosts.select(F.col("host").alias("verdict_of"), "trusted", "distrusted")
    out = rows.join(hosts, F.col("host").eqNullSafe(F.col("verdict_of")), "left").drop("verdict_of")
    passed = F.when(F.col("trusted"), F.col("n_soft") <= 1).when(F.col("distrusted"), F.col("n_strict") == 0).otherwise(F.col("n_soft") == 0)
    return out.withColumn("kept", ~F.col("base_failed") & passed)


def keep_good(docs: DataFrame, text_col: str = "text", host_col: str = "source") -> DataFrame:
    """The documents that the rules and their host's verdict keep, with all their columns."""
    return judge(docs, text_col, host_col).where("kept").select("row.*")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return judge(docs, keep=["doc_id"]).select("row.doc_id", *MEASURES, "base_failed", "n_soft", "kept", "trusted", "distrusted")


ORACLE = r"""
WITH t AS (
  SELECT doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), g AS (
  SELECT doc_id, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM t)
), d AS (SELECT doc_id, g FROM g GROUP BY doc_id, g HAVING count(*) > 1
), r AS (
  SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT g.doc_id, unnest([i, i + 1, i + 2]) AS p FROM g JOIN d ON g.doc_id = d.doc_id AND g.g = d.g) GROUP BY doc_id
), m AS (
  SELECT t.doc_id, source, CAST(len(w) AS BIGINT) AS n_words,
    CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
    CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
    CAST(len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]'))) - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))) AS BIGINT) AS n_dup_lines,
    CAST(coalesce(r.n, 0) AS BIGINT) AS n_repeat_words,
    CAST(length(t) - length(regexp_replace(t, '\p{Lu}', '', 'g')) AS BIGINT) AS n_capitals
  FROM t LEFT JOIN r ON t.doc_id = r.doc_id
), b AS (
  SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
    CAST(20 * n_symbols > word_chars AS INT) + CAST(10 * n_dup_lines > n_words AS INT)
      + CAST(word_chars < 2 * n_words OR word_chars > 15 * n_words AS INT) + CAST(2 * n_capitals > word_chars AS INT) AS n_soft,
    CAST(40 * n_symbols > word_chars AS INT) + CAST(20 * n_dup_lines > n_words AS INT)
      + CAST(word_chars < 2 * n_words OR word_chars > 15 * n_words AS INT) + CAST(4 * n_capitals > word_chars AS INT) AS n_strict
  FROM m
), h AS (
  SELECT source, CAST(count(*) AS DOUBLE) AS n, CAST(sum(CASE WHEN base_failed OR n_soft > 0 THEN 1 ELSE 0 END) AS DOUBLE) AS f FROM b GROUP BY source
), p AS (
  SELECT sum(f) / sum(n) AS mean, sum(f * f / n) / sum(n) AS s, 1 - sum(n * n) / (sum(n) * sum(n)) AS between_hosts, (count(*) - 1) / sum(n) AS sampling FROM h
), q AS (
  SELECT mean, CASE WHEN mean <= 0 OR mean >= 1 OR between_hosts <= sampling THEN 1e-6
    ELSE least(greatest(((s - mean * mean) / (mean * (1 - mean)) - sampling) / (between_hosts - sampling), 1e-6), 0.5) END AS rho FROM p
), z AS (SELECT source, (f + mean * (1 / rho - 1)) / (n + (1 / rho - 1)) AS rate, mean, sqrt(mean * (1 - mean) * rho) AS spread, rho > 1e-6 AS sure FROM h, q
), v AS (SELECT source, sure AND rate < mean - spread AS trusted, sure AND rate > mean + spread AS distrusted FROM z)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_capitals, base_failed, n_soft,
  NOT base_failed AND CASE WHEN trusted THEN n_soft <= 1 WHEN distrusted THEN n_strict = 0 ELSE n_soft = 0 END AS kept, trusted, distrusted
FROM b JOIN v ON b.source IS NOT DISTINCT FROM v.source
"""
