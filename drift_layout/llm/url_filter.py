"""URL filter: host/path rules first, then a weighted vocabulary found by Aho-Corasick.

``judge_urls`` adds host, path, rule, verdict and the vocabulary's counts to
any frame with a URL column.  Strict terms reject alone; soft terms reject once
the weights of the *distinct* ones that occur add up to ``soft_limit`` (each
weighs 1 unless the vocabulary says otherwise, so two different ones reject).  A
term counts only between boundaries: the characters next to it are neither
letters nor digits.  A vocabulary can be given as terms, as a mapping from term
to weight, or read from a table (``read_vocabulary``); terms are lower-cased
(A-Z), empty ones are left out, and a term listed as both kinds is strict.

Cases: a null URL, an empty one or one without ``://`` has empty host and path,
fits no rule, and is still searched for terms (null: none, verdict allow).
Repeated rows are judged one by one; an empty table gives an empty result;
other columns pass through ``judge_urls`` unless their names clash, in which
case the operator's own column wins.  The work is one pass over the rows with
no exchange, so skew and very long URLs only cost their own length.
"""

from __future__ import annotations

import math
from collections.abc import Mapping

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from .common import table

# The rules of the contract (action, host, path).
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
# The vocabulary.
STRICT = ("spam-farm", "porn", "xxx", "malware", "phishing", "escort", "warez")
SOFT = ("casino", "poker", "betting", "viagra", "replica", "payday", "adult", "dating", "torrent", "crack", "keygen", "clickbait", "feed", "bonus", "free", "win")
SOFT_LIMIT = 2

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_TO_LOWER = str.maketrans(_UPPER, _LOWER)


MOST_TERMS = 1_000_000  # terms of a vocabulary, which the driver sends to all executors


def weights_of(terms) -> dict[str, float]:
    """Weight of each term, lower-cased; terms without one weigh 1."""
    pairs = terms.items() if isinstance(terms, Mapping) else ((t, 1.0) for t in terms)
    return {t.translate(_TO_LOWER): float(w) for t, w in pairs if t}


def read_vocabulary(table: DataFrame, most: int = MOST_TERMS) -> tuple[list[str], dict[str, float]]:
    """(strict, soft) from rows (term, kind, weight): kind ``strict`` or ``soft``, a null weight is 1, rows without a term are left out.

    Of a soft term with several weights the largest counts.  More than ``most`` terms are an error, not a cut.
    """
    term = F.translate("term", _UPPER, _LOWER).alias("term")
    kinds = table.where("term is not null and term <> '' and kind in ('strict', 'soft')").groupBy(term, "kind")
    rows = kinds.agg(F.max(F.coalesce(F.col("weight").cast("double"), F.lit(1.0))).alias("weight")).orderBy("kind", "term").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"the vocabulary has more than {most} terms")
    return [r["term"] for r in rows if r["kind"] == "strict"], {r["term"]: r["weight"] for r in rows if r["kind"] == "soft"}


def automaton(strict=STRICT, soft=SOFT) -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for kind, terms in (("soft", soft), ("strict", strict)):
        for term, weight in weights_of(terms).items():
            found.add_word(term, (kind, term, weight))
    found.make_automaton()
    return found


def term_hits(matcher, url: str | None) -> tuple[int, int]:
    """Strict occurrences and distinct soft terms between boundaries."""
    strict, soft = found_terms(matcher, url)
    return strict, len(soft)


def found_terms(matcher, url: str | None) -> tuple[int, dict[str, float]]:
    """Strict occurrences, and the weights of the distinct soft terms, between boundaries."""
    if not url or not len(matcher):
        return 0, {}
    text = url.translate(_TO_LOWER)
    strict, soft = 0, {}
    for last, (kind, term, weight) in matcher.iter(text):
        first = last - len(term) + 1
        if (first and _alnum(text[first - 1])) or (last + 1 < len(text) and _alnum(text[last + 1])):
            continue
        if kind == "strict":
            strict += 1
        else:
            soft[term] = weight
    return strict, soft


def _alnum(c: str) -> bool:
    return "a" <= c <= "z" or "0" <= c <= "9"


def judge_urls(pages: DataFrame, url: str = "url", rules=RULES, strict=STRICT, soft=SOFT, soft_limit: float = SOFT_LIMIT) -> DataFrame:
    """``pages`` with host, path, rule, n_strict, n_soft, soft_weight and verdict."""
    own = ("host", "path", "rule", "n_strict", "n_soft", "soft_weight", "verdict")
    kept = pages.drop(*[c for c in own if c in pages.columns and c != url])
    schema = StructType([*kept.schema.fields, StructField("n_strict", LongType()), StructField("n_soft", LongType()), StructField("soft_weight", DoubleType())])

    def count(batches):
        matcher = automaton(strict, soft)
        for batch in batches:
            hits = [found_terms(matcher, u) for u in batch.column(url).to_pylist()]
            counts = pa.array([n for n, _ in hits], pa.int64()), pa.array([len(w) for _, w in hits], pa.int64()), pa.array([math.fsum(w.values()) for _, w in hits], pa.float64())
            columns = [*batch.columns, *counts]
            yield pa.RecordBatch.from_arrays(columns, names=[*batch.schema.names, "n_strict", "n_soft", "soft_weight"])

    counted = kept.mapInArrow(count, schema)
    text = F.coalesce(F.col(url), F.lit(""))
    host = F.translate(F.regexp_extract(text, r"://([^/?#]*)", 1), _UPPER, _LOWER)
    path = F.regexp_extract(text, r"://[^/?#]*([^?#]*)", 1)
    rule = action = F.lit(None).cast("string")
    for verdict, domain, prefix in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((F.col("host") == domain) | F.col("host").endswith("." + domain)) & F.col("path").startswith(prefix)
        rule = F.when(fits, domain + prefix).otherwise(rule)
        action = F.when(fits, verdict).otherwise(action)
    own_verdict = F.when((F.col("n_strict") > 0) | (F.col("soft_weight") >= soft_limit), "block").otherwise("allow")
    return (
        counted.withColumns({"host": host, "path": path})
        .withColumn("rule", rule)
        .withColumn("verdict", F.coalesce(action, own_verdict))
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge_urls(table(spark, sf_dir, "pages").select("page_id", "url"))
    return judged.select("page_id", "host", "path", "rule", "verdict", "n_strict", "n_soft")


def _sql() -> str:
    low = f"translate(coalesce(url, ''), '{_UPPER}', '{_LOWER}')"
    has = lambda term: f"regexp_matches(low, '(^|[^a-z0-9]){term}($|[^a-z0-9])')"
    strict = " + ".join(
        f"len(list_filter(range(1, len(low) + 1), lambda i: substr(low, i, {len(t)}) = '{t}'"
        f" AND NOT regexp_matches(substr(' ' || low, i, 1), '[a-z0-9]')"
        f" AND NOT regexp_matches(substr(low || ' ', i + {len(t)}, 1), '[a-z0-9]')))"
        for t in STRICT
    )
    soft = " + ".join(f"CAST({has(t)} AS BIGINT)" for t in SOFT)
    fits = [(f"(host = '{d}' OR ends_with(host, '.{d}')) AND starts_with(path, '{p}')", d + p, v) for v, d, p in sorted(RULES, key=lambda r: -len(r[1] + r[2]))]
    rule = "CASE " + " ".join(f"WHEN {c} THEN '{r}'" for c, r, _ in fits) + " END"
    act = "CASE " + " ".join(f"WHEN {c} THEN '{v}'" for c, _, v in fits) + " WHEN n_strict > 0 OR n_soft >= 2 THEN 'block' ELSE 'allow' END"
    return f"""
WITH u AS (SELECT page_id, {low} AS low, coalesce(url, '') AS url FROM pages),
p AS (SELECT page_id, translate(regexp_extract(url, '://([^/?#]*)', 1), '{_UPPER}', '{_LOWER}') AS host,
             regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path,
             CAST({strict} AS BIGINT) AS n_strict, CAST({soft} AS BIGINT) AS n_soft FROM u)
SELECT page_id, host, path, {rule} AS rule, {act} AS verdict, n_strict, n_soft FROM p"""


SQL = _sql()
