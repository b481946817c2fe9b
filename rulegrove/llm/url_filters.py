"""URL filters (operator 8): allow and block rules in a trie over reversed host labels and path segments.

A rule fits its host and all subdomains when the URL's path starts with the
rule's path; the longest fitting rule decides. Rules of equal length: the one
with the longer host, then block before allow; rules that are equal in all but the
verdict count as one that blocks. A trie travels with the task closure and holds
MAX_RULES at most; a longer list is judged in passes over the pages, each with a
trie of its own, and the best of all passes decides.

A null URL, or one without "://", has an empty host and path and gets the
default verdict; so does a URL that no rule fits. A URL of any length is read
whole, at most once a rule's length. A null page_id stays null; repeated rows
give repeated results; no rows in, no rows out; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import blocks, saved

MAX_RULES = 200_000
LOWER = {c: c + 32 for c in range(ord("A"), ord("Z") + 1)}

# Verdict, host, path of the rules in force.
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))


def host_and_path(url: str | None) -> tuple[str, str]:
    rest = (url or "").partition("://")[2]
    for mark in "?#":
        rest = rest.partition(mark)[0]
    host, slash, path = rest.partition("/")
    return host.translate(LOWER), slash + path


class UrlTrie:
    """Nodes are dicts by host label, then by path segment. "" holds (last piece of the rule's path, rank, rule, verdict)."""

    def __init__(self, rules: Sequence[tuple[str, str, str]]):
        self.hosts: dict = {}
        #: Slashes of the rule with the most; a path is split no further.
        self.depth = max((path.count("/") for _, _, path in rules), default=0) + 1
        for verdict, host, path in rules:
            node = self.hosts
            for label in reversed(host.translate(LOWER).split(".")):
                node = node.setdefault(label, {})
            node = node.setdefault(None, {})
            *whole, last = path.split("/")
            for segment in whole:
                node = node.setdefault(segment, {})
            rank = (len(host) + len(path), len(host), verdict == "block")
            node.setdefault(None, []).append((last, rank, host + path, verdict))

    def judge(self, host: str, path: str) -> tuple[tuple, str, str] | None:
        """(rank, rule, verdict) of the rule that decides."""
        best: tuple = ()
        node = self.hosts
        segments = path.split("/", self.depth)
        for label in reversed(host.split(".")):
            if (node := node.get(label)) is None:
                break
            at = node.get(None)
            for segment in segments:
                if at is None:
                    break
                for last, rank, rule, verdict in at.get(None, ()):
                    if segment.startswith(last) and (not best or rank > best[0]):
                        best = (rank, rule, verdict)
                at = at.get(segment)
        return best or None


FOUND = "page_id long, host string, path string, rule string, verdict string, total int, host_part int"


def filter_urls(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, default: str = "allow", most: int = MAX_RULES) -> DataFrame:
    """page_id, host, path, rule, verdict for every page; `most` rules in one pass."""

    def judged(trie: UrlTrie):
        def run(batches):
            for b in blocks(batches, column=2):
                rows = b.to_pydict()
                out = []
                for host, path, rule, verdict, total, part in zip(*(rows[k] for k in ("host", "path", "rule", "verdict", "total", "host_part"))):
                    found = trie.judge(host, path)
                    if found and (rule is None or found[0] > (total, part, verdict == "block")):
                        (total, part, _), rule, verdict = found
                    out.append((rule, verdict, total, part))
                yield pa.RecordBatch.from_pydict({
                    "page_id": b.column(0), "host": b.column(1), "path": b.column(2),
                    **{k: pa.array([x[n] for x in out], t) for n, (k, t) in enumerate((("rule", pa.string()), ("verdict", pa.string()), ("total", pa.int32()), ("host_part", pa.int32())))},
                })

        return run

    def read(batches):
        for b in blocks(batches):
            parts = [host_and_path(u) for u in b.column(1).to_pylist()]
            none = pa.nulls(len(parts), pa.int32())
            yield pa.RecordBatch.from_pydict({"page_id": b.column(0), "host": pa.array([h for h, _ in parts], pa.string()), "path": pa.array([p for _, p in parts], pa.string()), "rule": pa.nulls(len(parts), pa.string()), "verdict": pa.nulls(len(parts), pa.string()), "total": none, "host_part": none})

    found = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string")).mapInArrow(read, FOUND)
    for k in range(0, len(rules), most):
        found = (saved(found) if k else found).mapInArrow(judged(UrlTrie(rules[k : k + most])), FOUND)
    return found.select("page_id", "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


def op8_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"))


QUERIES = {"op8_url_filters": op8_url_filters}
ORACLES = {
    "op8_url_filters": r"""
with rest as (select page_id, case when strpos(url, '://') > 0 then regexp_extract(url[strpos(url, '://') + 3:], '^([^?#]*)', 1) else '' end as r from pages),
parts as (select page_id, translate(regexp_extract(r, '^([^/]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
  case when strpos(r, '/') > 0 then r[strpos(r, '/'):] else '' end as path from rest),
rules(verdict, rhost, rpath) as (values ('allow', 'com', '/'), ('block', 'example.com', '/en/'), ('allow', 'www.example.com', '/en/'), ('block', 'net', '/es/'), ('block', 'net', '/fr/')),
best as (select page_id, max_by(rhost || rpath, length(rhost || rpath)) as rule, max_by(verdict, length(rhost || rpath)) as verdict
  from parts join rules on (host = rhost or host like '%.' || rhost) and starts_with(path, rpath) group by page_id)
select p.page_id, p.host, p.path, b.rule, coalesce(b.verdict, 'allow') as verdict from parts p left join best b using (page_id)"""
}
