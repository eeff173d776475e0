"""URL filter: host/path rules, then a weighted vocabulary found by an Aho-Corasick automaton."""

from __future__ import annotations

import pkgutil
from dataclasses import dataclass, field
from pathlib import Path

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ascii_lower, table

STRICT = 1.0


def read_vocabulary(path: str | None = None) -> dict:
    """Term -> weight from lines term,weight (left out: the package's url_terms.csv); blank lines and those that start
    with # don't count. Read on the driver.

    A term of weight 1 rejects alone; soft terms reject when `soft_needed` different ones stand in the url."""
    text = Path(path).read_text() if path else pkgutil.get_data(__package__, "url_terms.csv").decode()
    rows = (line.strip() for line in text.splitlines())
    pairs = (line.rsplit(",", 1) for line in rows if line and not line.startswith("#"))
    return {term.strip().lower(): float(weight) for term, weight in pairs}


#: (host, path, verdict): fits the host and its subdomains where the url's path starts with the rule's; the longest wins.
RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]


@dataclass(frozen=True)
class UrlFilter:
    vocabulary: dict = field(default_factory=read_vocabulary)
    rules: list = field(default_factory=lambda: list(RULES))
    soft_needed: int = 2


def split_url(url):
    """host, path columns: null, or without ://, gives two empty strings."""
    url = F.coalesce(url, F.lit(""))
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.expr("substring(_u, instr(_u, '://') + 3)")).otherwise(F.lit(""))
    return at, rest


def _hits(vocabulary: dict):
    def run(batches):
        machine = ahocorasick.Automaton()
        for i, (term, weight) in enumerate(vocabulary.items()):
            machine.add_word(term, (i, len(term), weight))
        machine.make_automaton()
        for batch in batches:
            strict, soft, score = [], [], []
            for url in batch.column("_low").to_pylist():
                seen, n, total, u = set(), 0, 0.0, url or ""
                if u and vocabulary:
                    for end, (i, size, weight) in machine.iter(u):
                        lo = end - size + 1
                        if (lo == 0 or not u[lo - 1].isalnum()) and (end + 1 == len(u) or not u[end + 1].isalnum()):
                            total += weight
                            if weight >= STRICT:
                                n += 1
                            else:
                                seen.add(i)
                strict.append(n)
                soft.append(len(seen))
                score.append(total)
            out = [batch.column(k) for k in range(batch.num_columns)]
            yield pa.RecordBatch.from_arrays([*out, pa.array(strict, pa.int64()), pa.array(soft, pa.int64()), pa.array(score, pa.float64())], names=[*batch.schema.names, "n_strict", "n_soft", "weight"])

    return run


def judge_urls(df: DataFrame, id_col: str = "page_id", url_col: str = "url", config: UrlFilter | None = None) -> DataFrame:
    """id, host, path, rule, verdict, n_strict, n_soft, weight, for every row of df. Each task holds the automaton of
    the vocabulary, which is a parameter.

    A term counts where no letter or digit stands next to it. n_strict counts all places of strict terms, n_soft
    different soft terms. Null or empty urls: empty host and path, no rule, no terms, allow. Repeated rows are judged
    each; an empty table gives an empty one; other columns of df are not read."""
    config = config or UrlFilter()
    u = df.select(F.col(id_col).alias(id_col), F.coalesce(F.col(url_col), F.lit("")).alias("_u"))
    _, rest = split_url(F.col("_u"))
    u = u.withColumn("_rest", rest)
    u = u.withColumn("host", ascii_lower(F.regexp_extract("_rest", r"^([^/?#]*)", 1)))
    u = u.withColumn("path", F.regexp_extract(F.expr("substring(_rest, length(regexp_extract(_rest, '^([^/?#]*)', 1)) + 1)"), r"^([^?#]*)", 1))
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for host, path, what in sorted(config.rules, key=lambda r: len(r[0]) + len(r[1])):  # a longer rule is asked first
        fits = ((F.col("host") == host) | F.col("host").endswith(f".{host}")) & F.col("path").startswith(path)
        rule, verdict = F.when(fits, host + path).otherwise(rule), F.when(fits, what).otherwise(verdict)
    u = u.select(id_col, "host", "path", rule.alias("rule"), verdict.alias("_verdict"), ascii_lower(F.col("_u")).alias("_low"))
    schema = T.StructType([*u.schema.fields, T.StructField("n_strict", T.LongType()), T.StructField("n_soft", T.LongType()), T.StructField("weight", T.DoubleType())])
    hit = u.mapInArrow(_hits(config.vocabulary), schema)
    by_terms = F.when((F.col("n_strict") > 0) | (F.col("n_soft") >= config.soft_needed), "block").otherwise("allow")
    return hit.select(id_col, "host", "path", "rule", F.coalesce("_verdict", by_terms).alias("verdict"), "n_strict", "n_soft", "weight")


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(table(spark, sf_dir, "pages"))


def sql() -> str:
    """The same verdicts with one regular expression for each term."""
    vocabulary = read_vocabulary()
    strict = " + ".join(f"(len(regexp_split_to_array(s, '([^\\p{{L}}\\p{{N}}]){t}([^\\p{{L}}\\p{{N}}])')) - 1)" for t, w in vocabulary.items() if w >= STRICT)
    soft = " + ".join(f"CAST(regexp_matches(s, '([^\\p{{L}}\\p{{N}}]){t}([^\\p{{L}}\\p{{N}}])') AS INT)" for t, w in vocabulary.items() if w < STRICT)
    every = " + ".join(f"{w} * (len(regexp_split_to_array(s, '([^\\p{{L}}\\p{{N}}]){t}([^\\p{{L}}\\p{{N}}])')) - 1)" for t, w in vocabulary.items())
    ordered = sorted(RULES, key=lambda r: -len(r[0]) - len(r[1]))
    fits = lambda h, p: f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')"
    low = lambda c: f"translate({c}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH a AS (SELECT page_id, coalesce(url, '') u FROM pages),
b AS (SELECT *, CASE WHEN strpos(u, '://') > 0 THEN substr(u, strpos(u, '://') + 3) ELSE '' END r FROM a),
c AS (SELECT *, {low("regexp_extract(r, '^([^/?#]*)', 1)")} host, regexp_extract(r, '^[^/?#]*([^?#]*)', 1) path,
  ' ' || regexp_replace({low("u")}, '([^\\p{{L}}\\p{{N}}])', '\\1\\1', 'g') || ' ' s FROM b),
d AS (SELECT *, CAST({strict} AS BIGINT) n_strict, CAST({soft} AS BIGINT) n_soft, CAST({every} AS DOUBLE) weight,
  CASE {" ".join(f"WHEN {fits(h, p)} THEN '{h}{p}'" for h, p, _ in ordered)} END rule,
  CASE {" ".join(f"WHEN {fits(h, p)} THEN '{v}'" for h, p, v in ordered)} END v FROM c)
SELECT page_id, host, path, rule, coalesce(v, CASE WHEN n_strict > 0 OR n_soft >= 2 THEN 'block' ELSE 'allow' END) verdict, n_strict, n_soft, weight FROM d"""

