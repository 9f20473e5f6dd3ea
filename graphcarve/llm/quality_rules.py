"""Quality rules: a table of thresholds compiled into one Spark projection, without user functions.

Defined cases: a null or empty text has no words (all counts 0, base_failed); repeated rows are judged each on its own; an empty
table gives an empty result; further columns of the input are not read, so their names cannot clash.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import SPACE, documents, words

#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "the of and to in is a that it for on with as this by be are from or an was at which not but have has he she they we you "
    "der die das und den von zu mit sich auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie nach bei einer um am "
    "le la les de des du et un une en est que qui dans pour par sur au il elle ne se pas plus ce sont avec "
    "el los las del y una por con para su al lo como más pero sus o esta entre cuando"
).split()
#: Symbols that prose rarely uses.
SYMBOLS = "#*$%&|<>"
WINDOW = 8


@dataclass(frozen=True)
class Rule:
    """measure must lie in [low, high]; None leaves that side open."""

    measure: str
    low: float | None = None
    high: float | None = None


#: Production thresholds. Each measure is a ratio of the counts in measures().
RULES = (
    Rule("mean_word_chars", 1.5, 25.0),
    Rule("symbol_ratio", None, 0.25),
    Rule("stop_ratio", 0.02, 0.9),
    Rule("dup_line_ratio", None, 0.5),
    Rule("bang_ratio", None, 0.3),
    Rule("line_words", 1.0, None),
)


def counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with a struct column _c of counts. Steps are stacked projections over one scan; Catalyst keeps shared parts apart."""
    t = F.coalesce(F.col(text), F.lit(""))
    df = docs.withColumns({"_t": t, "_w": words(text)})
    df = df.withColumns({"_n": F.size("_w"), "_lines": F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))})
    df = df.withColumn(
        "_h",
        F.when(
            F.col("_n") > WINDOW,
            F.transform(F.sequence(F.lit(1), F.col("_n") - (WINDOW - 1)), lambda i: F.xxhash64(F.slice("_w", i, WINDOW))),
        ),
    )
    # Only texts in which some window recurs sort their windows.
    df = df.withColumn(
        "_s",
        F.when(F.size(F.array_distinct("_h")) < F.size("_h"), F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))),
    )
    df = df.withColumn(
        "_p",
        F.when(
            F.col("_s").isNotNull(),
            F.sort_array(
                F.transform(
                    F.filter(
                        F.transform(
                            "_s",
                            lambda e, k: F.struct(
                                e["i"].alias("i"),
                                (
                                    F.coalesce(F.get("_s", k - 1)["h"] == e["h"], F.lit(False))
                                    | F.coalesce(F.get("_s", k + 1)["h"] == e["h"], F.lit(False))
                                ).alias("again"),
                            ),
                        ),
                        lambda e: e["again"],
                    ),
                    lambda e: e["i"],
                )
            ),
        ),
    )
    covered = F.aggregate(
        F.transform("_p", lambda p, k: F.least(F.lit(WINDOW), F.coalesce(F.get("_p", k + 1), p + WINDOW) - p)),
        F.lit(0),
        lambda total, x: total + x,
    )
    # A filter on the counts would be pushed below the stacked projections and repeat their expressions, arrays within lambdas included. A condition that
    # always holds, but isn't deterministic, keeps filters above this projection.
    return df.withColumn(
        "_c",
        F.when(F.monotonically_increasing_id() >= 0, F.struct(
            F.col("_n").cast("long").alias("n_words"),
            F.length(F.regexp_replace("_t", SPACE, "")).cast("long").alias("word_chars"),
            F.length(F.regexp_replace("_t", f"[^{SYMBOLS}]+", "")).cast("long").alias("n_symbols"),
            (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
            F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
            F.size(F.filter("_w", lambda w: F.lower(w).isin(STOP_WORDS))).cast("long").alias("n_stop_words"),
            F.length(F.regexp_replace("_t", "[^!]+", "")).cast("long").alias("n_bangs"),
            F.size("_lines").cast("long").alias("n_lines"),
        )),
    ).drop("_t", "_w", "_n", "_lines", "_h", "_s", "_p")


def measures() -> dict[str, tuple[str, str]]:
    """measure -> (numerator, denominator), both counts."""
    return {
        "mean_word_chars": ("word_chars", "n_words"),
        "symbol_ratio": ("n_symbols", "n_words"),
        "stop_ratio": ("n_stop_words", "n_words"),
        "dup_line_ratio": ("n_dup_lines", "n_lines"),
        "bang_ratio": ("n_bangs", "n_words"),
        "line_words": ("n_words", "n_lines"),
    }


def compiled(rules: tuple[Rule, ...], count: str = "_c") -> Column:
    """The table as one boolean column; products of counts, no division by zero."""
    tests = [F.lit(True)]
    for r in rules:
        above, below = (F.col(count)[x] for x in measures()[r.measure])
        if r.low is not None:
            tests.append(above >= F.lit(r.low) * below)
        if r.high is not None:
            tests.append(above <= F.lit(r.high) * below)
    return reduce(lambda a, b: a & b, tests)


def base_failed(count: str = "_c") -> Column:
    c = F.col(count)
    return (c["n_words"] < 20) | (100 * c["n_repeat_words"] > 30 * c["n_words"])


def judge(docs: DataFrame, key: str = "doc_id", text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """One row per row: the key, the counts, base_failed and kept."""
    df = counts(docs.select(key, text), text)
    return df.select(key, "_c.*", base_failed().alias("base_failed"), (~base_failed() & compiled(rules)).alias("kept"))


def keep(docs: DataFrame, text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows that pass, with their own columns."""
    packed = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("_row"), docs[text].alias("_text"))
    return counts(packed, "_text").where(~base_failed() & compiled(rules)).select("_row.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(documents(spark, sf_dir))


def sql(rules: tuple[Rule, ...] = RULES) -> str:
    tests = ["true"]
    for r in rules:
        above, below = measures()[r.measure]
        if r.low is not None:
            tests.append(f"CAST({above} AS DOUBLE) >= CAST({r.low} AS DOUBLE) * {below}")
        if r.high is not None:
            tests.append(f"CAST({above} AS DOUBLE) <= CAST({r.high} AS DOUBLE) * {below}")
    stop = ", ".join(f"'{w}'" for w in STOP_WORDS)
    return rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT r, doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws,
        list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
g AS (SELECT r, i, array_to_string(ws[i:i + {WINDOW - 1}], ' ') AS gram FROM w, unnest(range(1, len(ws) - {WINDOW - 2})) AS u(i)),
again AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, gram) AS n FROM g) WHERE n > 1),
rep AS (SELECT r, CAST(count(DISTINCT i + o) AS BIGINT) AS n FROM again, unnest(range(0, {WINDOW})) AS u(o) GROUP BY r),
c AS (SELECT w.doc_id, CAST(len(ws) AS BIGINT) AS n_words,
        CAST(length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
        CAST(length(regexp_replace(text, '[^{SYMBOLS}]+', '', 'g')) AS BIGINT) AS n_symbols,
        CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
        coalesce(rep.n, 0) AS n_repeat_words,
        CAST(len(list_filter(ws, lambda x: lower(x) IN ({stop}))) AS BIGINT) AS n_stop_words,
        CAST(length(regexp_replace(text, '[^!]+', '', 'g')) AS BIGINT) AS n_bangs, CAST(len(lines) AS BIGINT) AS n_lines
      FROM w LEFT JOIN rep USING (r)),
b AS (SELECT *, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed FROM c)
SELECT *, (NOT base_failed AND {" AND ".join(tests)}) AS kept FROM b"""
