"""URL rules: each is indexed by its rarest literal token, and runs only on URLs that hold that token."""

from __future__ import annotations

import re
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TOKEN = re.compile(r"[A-Za-z0-9]+")
#: Rules that one pass carries to the executors; more rules take more passes.
PASS_RULES = 50_000
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


@dataclass(frozen=True)
class UrlRule:
    """``pattern`` is searched in host and path together; ``literals`` are whole tokens that any URL it matches holds."""

    name: str
    block: bool
    pattern: str
    literals: tuple[str, ...]
    weight: int
    listed: bool = True


def site_rule(name: str, block: bool) -> UrlRule:
    """A rule like ``example.com/en/7``: the host and its subdomains, and paths that begin so. The longest rule wins."""
    host, slash, rest = name.partition("/")
    host = host.translate(LOWER)
    body = host + slash + rest
    # The last token of a prefix may go on in the URL, so it is no whole token unless a separator follows.
    whole = [m[0] for m in TOKEN.finditer(body) if m.end() < len(body)] or TOKEN.findall(host)
    return UrlRule(name, block, rf"^(?:[^/]*\.)?{re.escape(body)}" if slash else rf"^(?:[^/]*\.)?{re.escape(host)}(?:/|$)", tuple(whole), len(name))


def host_word_rule(*words: str) -> UrlRule:
    """The method's own kind: blocks hosts in which these words stand together, joined by a hyphen or dot."""
    return UrlRule("-".join(words), True, r"^(?:[^/]*[.-])?" + "[.-]".join(map(re.escape, words)) + r"(?:[.-][^/]*)?(?:/|$)", words, -1, listed=False)


#: The rules of the contract.
SITE_RULES = (site_rule("com/en/", True), site_rule("example.com/en/7", False), site_rule("net/de/", False), site_rule("example.net/de/8", True), site_rule("org/es/", True))
#: Word pairs of hosts that sell or spam.
WORD_RULES = tuple(host_word_rule(*w.split()) for w in ("cheap pills", "free casino", "online casino", "adult cams", "buy viagra", "payday loans"))


def split_url(url: str | None) -> tuple[str, str]:
    """(host, path): what stands after the first ``://`` up to ``/``, ``?`` or ``#``; then up to ``?`` or ``#``."""
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    stop = next((k for k, c in enumerate(rest) if c in "/?#"), len(rest))
    path = rest[stop:]
    end = next((k for k, c in enumerate(path) if c in "?#"), len(path))
    return rest[:stop].translate(LOWER), path[:end]


def token_counts(pages: DataFrame, url: str, tokens: Sequence[str]) -> dict[str, int]:
    """In how many URLs each of the tokens stands; there are as many results as tokens at most.

    The wanted tokens are the literals of a pass's rules, PASS_RULES times a few short words at most, so they are broadcast.
    """
    wanted = F.broadcast(pages.sparkSession.createDataFrame([(t,) for t in tokens], "token string"))
    rows = pages.select(F.explode(F.array_distinct(F.regexp_extract_all(F.col(f"`{url}`"), F.lit("[A-Za-z0-9]+"), F.lit(0)))).alias("token"))
    return {r[0]: r[1] for r in rows.join(wanted, "token", "left_semi").groupBy("token").count().collect()}


def index_rules(rules: Sequence[UrlRule], counts: dict[str, int]) -> dict[str, list[UrlRule]]:
    """Rules by the literal that fewest URLs hold; a rule without literals stands under the empty token."""
    index: dict[str, list[UrlRule]] = {}
    for r in rules:
        index.setdefault(min(r.literals, key=lambda t: (counts.get(t, 0), t), default=""), []).append(r)
    return index


class RuleIndex:
    """The strongest rule for a URL: the greatest weight, then a blocking one, then the least name."""

    def __init__(self, index: dict[str, list[UrlRule]]):
        self.index = {t: [(r, re.compile(r.pattern, re.S)) for r in rules] for t, rules in index.items()}
        self.tried = 0

    def best(self, host: str, path: str) -> UrlRule | None:
        whole, found = host + path, None
        for token in {*TOKEN.findall(whole), ""}:
            for rule, pattern in self.index.get(token, ()):
                self.tried += 1
                if pattern.search(whole) and (found is None or (-rule.weight, not rule.block, rule.name) < (-found.weight, not found.block, found.name)):
                    found = rule
        return found


def judge_urls(pages: DataFrame, rules: Sequence[UrlRule] = SITE_RULES + WORD_RULES, url: str = "url", ident: str = "page_id", pass_rules: int = PASS_RULES) -> DataFrame:
    """Per row: page_id, host, path, rule, verdict.

    Null URLs and those without ``://`` have an empty host and path, which rules with a host never fit. ``rule`` is a listed
    rule's name or null; the method's own word rules only set the verdict. Rows no rule fits are allowed. Repeated rows are
    judged each; other columns are not read; an empty table or no rules give what is to be expected. Literals are counted
    over all URLs, once for each pass of ``pass_rules`` rules.
    """
    rules = list(rules)
    best = "struct<weight:int,block:boolean,name:string,listed:boolean>"
    rows = pages.select(F.col(f"`{ident}`").cast("long").alias("page_id"), F.col(f"`{url}`").cast("string").alias("url"), F.lit(None).cast(best).alias("best"))
    kind = pa.struct([("weight", pa.int32()), ("block", pa.bool_()), ("name", pa.string()), ("listed", pa.bool_())])

    def strength(x: dict) -> tuple:
        return -x["weight"], not x["block"], x["name"]

    def one_pass(chunk: list[UrlRule]) -> object:
        # What goes to the executors is this pass's rules alone; a row carries the strongest rule so far.
        index = index_rules(chunk, token_counts(pages, url, sorted({t for r in chunk for t in r.literals})))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = RuleIndex(index)
            for batch in batches:
                found = []
                for value, old in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                    r = known.best(*split_url(value))
                    new = None if r is None else {"weight": r.weight, "block": r.block, "name": r.name, "listed": r.listed}
                    found.append(min((x for x in (old, new) if x), key=strength, default=None))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, kind)], names=["page_id", "url", "best"])

        return run

    for first in range(0, len(rules), pass_rules):
        rows = rows.mapInArrow(one_pass(rules[first : first + pass_rules]), f"page_id long, url string, best {best}")

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = [split_url(u) for u in batch.column(1).to_pylist()]
            found = batch.column(2).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([p[0] for p in parts], pa.string()), pa.array([p[1] for p in parts], pa.string()), pa.array([r["name"] if r and r["listed"] else None for r in found], pa.string()), pa.array(["block" if r and r["block"] else "allow" for r in found], pa.string())], names=["page_id", "host", "path", "rule", "verdict"])

    return rows.mapInArrow(tell, "page_id long, host string, path string, rule string, verdict string")


ORACLE = r"""
WITH p AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
u AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM p),
r(rule, rhost, rpath, verdict) AS (VALUES
  ('com/en/', 'com', '/en/', 'block'), ('example.com/en/7', 'example.com', '/en/7', 'allow'), ('net/de/', 'net', '/de/', 'block'),
  ('example.net/de/8', 'example.net', '/de/8', 'block'), ('org/es/', 'org', '/es/', 'block')),
m AS (
  SELECT u.*, r.rule, r.verdict FROM u LEFT JOIN r
    ON (u.host = r.rhost OR ends_with(u.host, '.' || r.rhost)) AND starts_with(u.path, r.rpath)
  QUALIFY row_number() OVER (PARTITION BY page_id ORDER BY length(r.rule) DESC NULLS LAST) = 1)
SELECT page_id, host, path, rule,
       coalesce(verdict, CASE WHEN regexp_matches(host, '(^|[.-])(cheap[.-]pills|free[.-]casino|online[.-]casino|adult[.-]cams|buy[.-]viagra|payday[.-]loans)([.-]|$)')
                              THEN 'block' ELSE 'allow' END) AS verdict
FROM m
"""
