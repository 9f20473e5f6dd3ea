"""URL filters: rules indexed by their rarest literal token.

A url's tokens fetch candidate rules and only those run their regular expressions. A rule's rarest token is that which the fewest urls hold, counted over
all urls; rules without a whole literal token are always candidates. The index travels to the workers in blocks of a bounded number of rules; more rules
make more passes over the same rows, each carrying on the best match so far, so nothing is dropped and nothing is shuffled.

Defined cases: a null url, or one without ://, has an empty host and path and fits no rule; the default verdict is allow; rows are judged one by one, so
repeated rows and null ids stay; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, tune

TOKEN = re.compile(r"[a-z0-9]+")
BLOCK_RULES = 50_000
DEFAULT = "allow"


@dataclass(frozen=True)
class SiteRule:
    """A host with all its subdomains, and the beginning of a path."""

    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    @property
    def pattern(self) -> str:
        return rf"(?:[^/?#]*\.)?{re.escape(self.name)}"

    @property
    def literals(self) -> list[str]:
        # the last run of a path that doesn't end with a mark may be the beginning of a longer token
        whole = self.name if not self.name[-1:].isalnum() else re.sub(r"[A-Za-z0-9]+$", "", self.name)
        return TOKEN.findall(whole.lower())


@dataclass(frozen=True)
class PatternRule:
    """A regular expression searched in the lower-case url; literals are tokens that any url it matches must hold."""

    verdict: str
    name: str
    pattern: str
    literals: tuple[str, ...] = ()


#: The given rules.
SITE_RULES = (
    SiteRule("allow", "com", "/"),
    SiteRule("block", "example.com", "/en/"),
    SiteRule("allow", "www.example.com", "/en/"),
    SiteRule("block", "net", "/es/"),
    SiteRule("block", "net", "/fr/"),
)
#: The method's own rules for urls that no given rule fits.
PATTERN_RULES = (
    PatternRule("block", "account pages", r"/login(/|\?|#|$)", ("login",)),
    PatternRule("block", "carts", r"/cart(/|\?|#|$)", ("cart",)),
    PatternRule("block", "advertising hosts", r"://ads[.]", ("ads",)),
    PatternRule("block", "trackers", r"[?&]utm_source=", ("utm", "source")),
    PatternRule("block", "programs", r"[.]exe(\?|#|$)", ("exe",)),
)


def host_and_path(url: str | None) -> tuple[str, str]:
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    end = min((i for i in map(rest.find, "/?#") if i >= 0), default=len(rest))
    path = re.split(r"[?#]", rest[end:], maxsplit=1)[0]
    return re.sub("[A-Z]+", lambda m: m[0].lower(), rest[:end]), path


def token_counts(urls: DataFrame, column: str, tokens: set[str]) -> dict[str, int]:
    """Over all urls, how many hold each of the given tokens: one aggregate of as many rows as the rules have tokens."""
    found = urls.select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower(F.col(column)), F.lit("([a-z0-9]+)")))).alias("t"))
    rules = urls.sparkSession.createDataFrame([(t,) for t in sorted(tokens)], "t string")
    return {r["t"]: r["count"] for r in found.join(F.broadcast(rules), "t").groupBy("t").count().collect()}


class Index:
    """Rules by rarest token. `fit` is how a rule is tried: site rules on host and path, pattern rules on the whole url."""

    def __init__(self, rules, counts: dict[str, int]):
        self.by_token: dict[str, list] = {}
        self.always: list = []
        for r in rules:
            entry = (r, re.compile(r.pattern))
            if r.literals:
                self.by_token.setdefault(min(r.literals, key=lambda t: (counts.get(t, 0), -len(t), t)), []).append(entry)
            else:
                self.always.append(entry)

    def best(self, tokens: set[str], url: str, site: str | None):
        """The fitting rule that wins: site rules before pattern rules, then the longest, then the first by name."""
        fits = []
        for entries in (self.always, *(self.by_token[t] for t in tokens if t in self.by_token)):
            for rule, regex in entries:
                if isinstance(rule, SiteRule):
                    if site is not None and regex.match(site):
                        fits.append(rule)
                elif regex.search(url):
                    fits.append(rule)
        return max(fits, key=rank, default=None)


def rank(rule) -> tuple:
    return isinstance(rule, SiteRule), len(rule.name), [-ord(c) for c in rule.name]


def judge(pages: DataFrame, rules=SITE_RULES + PATTERN_RULES, key: str = "page_id", url: str = "url", block: int = BLOCK_RULES) -> DataFrame:
    """(key, host, path, rule, verdict, reason): rule is that of the fitting site rule, else null; reason names the pattern rule."""
    spark = tune(pages.sparkSession)
    rules = list(rules)
    counts = token_counts(pages, url, {t for r in rules for t in r.literals}) if rules else {}
    blocks = [spark.sparkContext.broadcast(Index(rules[i : i + block], counts)) for i in range(0, len(rules), block)]

    def make():
        def step(batch: pa.RecordBatch):
            cols: dict[str, list] = {k: [] for k in ("host", "path", "rule", "verdict", "reason")}
            for u in batch.column(1).to_pylist():
                host, path = host_and_path(u)
                low = (u or "").lower()
                tokens = set(TOKEN.findall(low))
                found = [r for b in blocks if (r := b.value.best(tokens, low, host + path if path else None))]
                r = max(found, key=rank, default=None)
                site = isinstance(r, SiteRule)
                for k, v in zip(cols, (host, path, r.name if site else None, r.verdict if r else DEFAULT, r.name if r and not site else None), strict=True):
                    cols[k].append(v)
            yield batch_of(_key=batch.column(0), **{k: pa.array(v, pa.string()) for k, v in cols.items()})

        return step

    kind = pages.schema[key].dataType.simpleString()
    out = map_batches(pages.select(F.col(key).alias("_key"), url), make, f"_key {kind}, host string, path string, rule string, verdict string, reason string")
    return out.withColumnRenamed("_key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(documents(spark, sf_dir, "pages"))


def sql() -> str:
    """DuckDB: every rule against every url, which five given rules allow."""
    given = ", ".join(f"('{r.verdict}', '{r.host}', '{r.path}')" for r in SITE_RULES)
    own = " ".join(f"WHEN regexp_matches(low, '{r.pattern}') THEN '{r.name}'" for r in sorted(PATTERN_RULES, key=rank, reverse=True))
    return rf"""
WITH rules(verdict, host, path) AS (VALUES {given}),
u AS (SELECT row_number() OVER () AS r, page_id, coalesce(lower(url), '') AS low,
        CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT *, regexp_extract(rest, '^[^/?#]*') AS raw FROM u),
p AS (SELECT r, page_id, low, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
        regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') AS path FROM h),
f AS (SELECT p.r, arg_max(rules.host || rules.path, length(rules.host || rules.path)) AS rule, arg_max(rules.verdict, length(rules.host || rules.path)) AS verdict
      FROM p JOIN rules ON (p.host = rules.host OR ends_with(p.host, '.' || rules.host)) AND starts_with(p.path, rules.path) GROUP BY p.r),
o AS (SELECT *, CASE {own} END AS own FROM p)
SELECT page_id, host, path, rule, CASE WHEN rule IS NOT NULL THEN verdict WHEN own IS NOT NULL THEN 'block' ELSE '{DEFAULT}' END AS verdict,
  CASE WHEN rule IS NULL THEN own END AS reason FROM o LEFT JOIN f USING (r)"""
