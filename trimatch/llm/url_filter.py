"""URL filter: host and path rules, and a weighted vocabulary searched by an Aho-Corasick automaton.

A rule decides a url whose host is the rule's or a subdomain of it and whose path starts with the rule's path; the longest rule
wins (block before allow among equals). Where none fits, the vocabulary decides: one strict term, or distinct soft terms whose
weights reach the threshold, block the url. A term counts only between boundaries, that is where no letter or digit touches it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import partial

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rules and terms travel with the tasks: at most so many of each.
MAX_RULES = 200_000

STRICT = ("adult", "casino", "escort", "hentai", "malware", "phishing", "porn", "viagra", "warez", "xxx")
#: 2: seldom in a harmless url; 1: common in those too. None reaches the threshold by itself.
SOFT = {
    "ads": 2, "bet": 1, "bets": 2, "betting": 2, "bonus": 1, "cheap": 1, "click": 1, "crack": 2, "dating": 2, "deals": 1, "diet": 1,
    "farm": 1, "free": 1, "jackpot": 2, "keygen": 2, "loans": 1, "nude": 2, "pharmacy": 1, "pills": 2, "poker": 2, "replica": 2,
    "sexy": 2, "slots": 2, "spam": 2, "torrent": 2, "track": 1, "win": 1, "winner": 1,
}
THRESHOLD = 3


@dataclass(frozen=True)
class Rule:
    action: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path


@dataclass(frozen=True)
class Vocabulary:
    strict: tuple[str, ...] = STRICT
    soft: dict[str, int] = field(default_factory=lambda: dict(SOFT))
    threshold: int = THRESHOLD

    def automaton(self) -> ahocorasick.Automaton:
        found = ahocorasick.Automaton()
        for term in self.strict:
            found.add_word(term.lower(), (term, True))
        for term in self.soft:
            if term not in self.strict:
                found.add_word(term.lower(), (term, False))
        if len(found):
            found.make_automaton()
        return found


#: The rules that op2 fixes.
CONTRACT_RULES = (
    Rule("allow", "com", "/"), Rule("block", "example.com", "/en/"), Rule("allow", "www.example.com", "/en/"),
    Rule("block", "net", "/es/"), Rule("block", "net", "/fr/"),
)


def host_and_path(url):
    """The host (after the first ://, A-Z lower-cased) and the path of a url column; empty where there is none."""
    after = F.when(F.instr(url, "://") > 0, F.expr(f"substring({url}, instr({url}, '://') + 3)")).otherwise(F.lit("/"))
    host = F.translate(F.regexp_extract(after, "^[^/?#]*", 0), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(after, "^[^/?#]*([^?#]*)", 1)
    has = F.coalesce(F.instr(url, "://") > 0, F.lit(False))
    return F.when(has, host).otherwise(F.lit("")), F.when(has, path).otherwise(F.lit(""))


class RuleBook:
    """Rules by host; a lookup walks the suffixes of a host at its dots."""

    def __init__(self, rules: tuple[Rule, ...]):
        if len(rules) > MAX_RULES:
            raise ValueError(f"more than {MAX_RULES} rules")
        self.by_host: dict[str, list[Rule]] = {}
        for r in rules:
            self.by_host.setdefault(r.host, []).append(r)

    def find(self, host: str, path: str) -> Rule | None:
        best, suffix = None, host
        while suffix:
            for r in self.by_host.get(suffix, ()):
                if path.startswith(r.path) and (best is None or (len(r.name), r.action == "block") > (len(best.name), best.action == "block")):
                    best = r
            _, _, suffix = suffix.partition(".")
        return best


def hits(text: str, automaton: ahocorasick.Automaton) -> tuple[set[str], set[str]]:
    """The distinct strict and soft terms between boundaries in lower-cased text."""
    strict: set[str] = set()
    soft: set[str] = set()
    if len(automaton):
        for end, (term, hard) in automaton.iter(text):
            start = end - len(term) + 1
            if (start == 0 or not text[start - 1].isalnum()) and (end + 1 == len(text) or not text[end + 1].isalnum()):
                (strict if hard else soft).add(term)
    return strict, soft


OUT = "host string, path string, rule string, verdict string, strict_terms array<string>, soft_terms array<string>, soft_weight long"


def _judge(rules: tuple[Rule, ...], vocabulary: Vocabulary, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    book, automaton = RuleBook(rules), vocabulary.automaton()
    for b in batches:
        out: list[list] = [[], [], [], [], []]
        for url, host, path in zip(*(c.to_pylist() for c in b.columns[1:4]), strict=True):
            rule = book.find(host, path)
            strict, soft = hits((url or "").lower(), automaton)
            weight = sum(vocabulary.soft[t] for t in soft)
            bad = bool(strict) or weight >= vocabulary.threshold
            for column, x in zip(out, (rule and rule.name, rule.action if rule else "block" if bad else "allow", sorted(strict), sorted(soft), weight), strict=True):
                column.append(x)
        terms = pa.list_(pa.string())
        yield pa.RecordBatch.from_arrays(
            [b.column(0), b.column(2), b.column(3), pa.array(out[0], pa.string()), pa.array(out[1], pa.string()), pa.array(out[2], terms), pa.array(out[3], terms), pa.array(out[4], pa.int64())],
            ["id", "host", "path", "rule", "verdict", "strict_terms", "soft_terms", "soft_weight"],
        )


def judge_urls(
    pages: DataFrame, *, id_col: str = "page_id", url: str = "url", rules: tuple[Rule, ...] = CONTRACT_RULES, vocabulary: Vocabulary | None = None
) -> DataFrame:
    """One row per input row: id_col, host, path, rule (null where none fits), verdict (allow or block), and the terms found.

    Only the id and the url are read. A null url, or one without ://, has an empty host and path, so that no rule fits; the
    vocabulary still reads what there is. Repeated rows stay; an empty table gives an empty result."""
    slim = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url).cast("string").alias("url"))
    host, path = host_and_path("url")
    found = slim.select("id", "url", host.alias("host"), path.alias("path")).mapInArrow(partial(_judge, rules, vocabulary or Vocabulary()), f"id long, {OUT}")
    return found.withColumnRenamed("id", id_col)


def op2_url_filter(spark, sf_dir: str) -> DataFrame:
    found = judge_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return found.select("page_id", "host", "path", "rule", "verdict", F.size("strict_terms").alias("strict_hits"), F.size("soft_terms").alias("soft_hits"), "soft_weight")


def _oracle() -> str:
    term = lambda t: f"CAST(regexp_matches(u, '(^|[^\\pL\\pN]){t}([^\\pL\\pN]|$)') AS INT)"
    fits = lambda r: f"(host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}')"
    ordered = sorted(CONTRACT_RULES, key=lambda r: -len(r.name))
    names = " ".join(f"WHEN {fits(r)} THEN '{r.name}'" for r in ordered)
    actions = " ".join(f"WHEN rule = '{r.name}' THEN '{r.action}'" for r in ordered)
    return f"""
WITH p AS (
  SELECT page_id, lower(coalesce(url, '')) AS u, coalesce(contains(url, '://'), false) AS has, substr(url, instr(url, '://') + 3) AS rest FROM pages
), h AS (
  SELECT page_id, u,
         CASE WHEN has THEN translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
         CASE WHEN has THEN regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM p
), r AS (
  SELECT *, CASE {names} END AS rule, {' + '.join(map(term, STRICT))} AS strict_hits, {' + '.join(map(term, SOFT))} AS soft_hits,
         {' + '.join(f"{w} * {term(t)}" for t, w in SOFT.items())} AS soft_weight
  FROM h
)
SELECT page_id, host, path, rule,
       CASE {actions} WHEN strict_hits > 0 OR soft_weight >= {THRESHOLD} THEN 'block' ELSE 'allow' END AS verdict,
       CAST(strict_hits AS INT) AS strict_hits, CAST(soft_hits AS INT) AS soft_hits, CAST(soft_weight AS BIGINT) AS soft_weight
FROM r
"""


ORACLE = _oracle()
