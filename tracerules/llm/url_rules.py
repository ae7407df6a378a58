"""URL allow and block rules by a sorted sweep over reversed hosts.

A host's labels, last one first, each followed by a dot, make its key: all
subdomains of a host then lie in one interval of keys that starts with the host's
own key.  Pages are range-partitioned and sorted by (key, path), so a hot host
spreads over partitions.  Each partition is swept in order beside the sorted rule
hosts, with a stack of the rule hosts whose intervals are open; the page's path
picks among the stacked rules.  The longest rule that fits (host and path
together) wins, and of equally long ones that with the longer host.

Rules travel with the tasks in blocks of at most ``MAX_RULE_BYTES``; more rules
make more sweeps over the same sorted rows, each handing on the best so far, so
any number of rules gives the same result.

Defined results: null urls and urls without ``://`` have empty host and path and
fit no rule; empty tables give empty results; of rules with the same host and
path, block wins; rules without a host are refused.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_RULE_BYTES = 64 << 20


@dataclass(frozen=True)
class UrlRule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    @classmethod
    def parse(cls, verdict: str, text: str) -> UrlRule:
        """``example.com/en/``: the host up to the first slash, the path prefix from there."""
        host, slash, rest = text.partition("/")
        if verdict not in ("allow", "block") or not host:
            raise ValueError(f"not a rule: {verdict} {text}")
        return cls(verdict, host.lower(), slash + rest)


def reversed_host(host: str) -> str:
    return "".join(label + "." for label in reversed(host.split("."))) if host else ""


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of the contract; both empty without ``://``."""
    has = F.coalesce(F.instr(url, "://") > 0, F.lit(False))
    rest = F.regexp_replace(url, r"(?s)^.*?://", "")
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.when(has, host).otherwise(""), F.when(has, path).otherwise("")


def key_of(host: Column) -> Column:
    return F.when(host == "", F.lit("")).otherwise(F.concat(F.array_join(F.reverse(F.split(host, r"\.")), "."), F.lit(".")))


def _blocks(rules: Iterable[UrlRule]) -> list[list[tuple[str, list[tuple[str, str, str]]]]]:
    """Sorted rule hosts with their (path, name, verdict), longest path first, in blocks of bounded size."""
    by: dict[str, dict[str, UrlRule]] = {}
    for r in rules:
        own = by.setdefault(reversed_host(r.host), {})
        if r.path not in own or r.verdict == "block":
            own[r.path] = r
    out, size = [[]], 0
    for key in sorted(by):
        entry = (key, [(p, r.name, r.verdict) for p, r in sorted(by[key].items(), key=lambda x: (-len(x[0]), x[0]))])
        size += len(key) + sum(len(p) + len(n) for p, n, _ in entry[1])
        if size > MAX_RULE_BYTES and out[-1]:
            out.append([])
            size = 0
        out[-1].append(entry)
    return out


def _rank(name: str) -> tuple[int, int]:
    """Length of a rule, and of its host."""
    return len(name), len(name.partition("/")[0])


def _sweep(block: list[tuple[str, list[tuple[str, str, str]]]], last: bool, default: str):
    keys = [k for k, _ in block]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, stack, host = 0, [], None
        for batch in batches:
            best, said = batch.column("rule").to_pylist(), batch.column("verdict").to_pylist()
            for i, (key, path) in enumerate(zip(batch.column("key").to_pylist(), batch.column("path").to_pylist(), strict=True)):
                if key != host:
                    host = key
                    # Rule hosts that start at or before this key open; those whose interval it has left close.
                    while at < len(keys) and keys[at] <= key:
                        while stack and not keys[at].startswith(stack[-1][0]):
                            stack.pop()
                        stack.append(block[at])
                        at += 1
                    while stack and not key.startswith(stack[-1][0]):
                        stack.pop()
                for _, paths in reversed(stack):
                    for prefix, name, verdict in paths:
                        if path.startswith(prefix):
                            if best[i] is None or _rank(name) > _rank(best[i]):
                                best[i], said[i] = name, verdict
                            break
            if last:
                said = [x or default for x in said]
            columns = [batch.column("page_id"), batch.column("key"), batch.column("host"), batch.column("path"), pa.array(best, pa.string()), pa.array(said, pa.string())]
            yield pa.RecordBatch.from_arrays(columns, ["page_id", "key", "host", "path", "rule", "verdict"])

    return run


def judge_urls(pages: DataFrame, rules: Iterable[UrlRule], default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule (null where none fits) and verdict of every page."""
    url = F.col(url_col)
    host, path = url_parts(url)
    rows = pages.select(F.col(id_col).alias("page_id"), host.alias("host"), path.alias("path"))
    rows = rows.select("page_id", key_of(F.col("host")).alias("key"), "host", "path", F.lit(None).cast("string").alias("rule"), F.lit(None).cast("string").alias("verdict"))
    rows = rows.repartitionByRange("key", "path", "page_id").sortWithinPartitions("key", "path")
    kind = dict(rows.dtypes)["page_id"]
    blocks = _blocks(rules)
    for k, block in enumerate(blocks):
        rows = rows.mapInArrow(_sweep(block, k == len(blocks) - 1, default), f"page_id {kind}, key string, host string, path string, rule string, verdict string")
    return rows.select("page_id", "host", "path", "rule", "verdict")
