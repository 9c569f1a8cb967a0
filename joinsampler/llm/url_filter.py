"""URL filter: a sorted sweep over reversed-host keys with a stack of nested rules."""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Rules that one pass holds in a worker; more rules are swept in several passes.
RULES_PER_PASS = 200_000


@dataclass(frozen=True)
class Rule:
    """``verdict`` for a host with all its subdomains and every path that starts with ``path``."""

    host: str
    path: str
    verdict: str

    @property
    def text(self) -> str:
        return self.host + self.path

    @property
    def size(self) -> tuple[int, int]:
        """What the longest rule is chosen by."""
        return len(self.text), len(self.host)

    @property
    def key(self) -> str:
        return host_key(self.host)


def parse_rule(verdict: str, text: str) -> Rule:
    host, slash, rest = text.partition("/")
    return Rule(host, slash + rest, verdict)


def host_key(host: str) -> str:
    """Labels from the right, each closed by a dot: a domain and its subdomains are one interval of keys."""
    return "".join(f"{label}." for label in reversed(host.split("."))) if host else ""


def url_host(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(_url, instr(_url, '://') + 3)")).otherwise(F.lit(""))
    return F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def url_path(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(_url, instr(_url, '://') + 3)")).otherwise(F.lit(""))
    return F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def _nested(keys: list[str]) -> list[int]:
    """For sorted distinct keys: the number of the longest other key that each starts with, or -1."""
    parents, active = [], []
    for j, key in enumerate(keys):
        while active and not key.startswith(keys[active[-1]]):
            active.pop()
        parents.append(active[-1] if active else -1)
        active.append(j)
    return parents


def _sweep(keys: Iterable[str], rules: list[str], parents: list[int]) -> Iterator[tuple[str, int]]:
    """(key, number of the longest rule key that it starts with, or -1), for the keys in order.

    Prefixes are intervals of sorted keys, and intervals nest: the innermost that is open at a key lies on the
    stack of the last rule before it, which ``parents`` keeps. Rules between two keys are leapt over, so a
    sweep costs by its keys, however many rules there are.
    """
    j = 0
    for key in sorted(keys):
        j = bisect_right(rules, key, j)
        top = j - 1
        while top >= 0 and not key.startswith(rules[top]):
            top = parents[top]
        yield key, top


def filter_urls(pages: DataFrame, rules: list[Rule], id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """Judge every url: id, host, path, rule (null if none fits), verdict.

    The longest rule (host and path together, then the longer host, then the first of equal rules) wins.
    Null urls, urls without ``://`` and empty urls have an empty host and path; only a rule with an empty host
    and path fits them. Repeated rows are judged one by one; other columns of ``pages`` are not read.

    Each Arrow batch is swept twice, so pages are never shuffled and no host is hot: its hosts against the host
    keys of the rules, then the paths under every host key that encloses a host against the rules of that key.
    """
    rows = pages.select(F.col(id_col).alias("_id"), F.coalesce(F.col(url_col), F.lit("")).alias("_url"))
    rows = rows.select("_id", url_host(F.col("_url")).alias("host"), url_path(F.col("_url")).alias("path"), F.lit(None).cast("string").alias("rule"), F.lit(None).cast("int").alias("width"), F.lit(None).cast("string").alias("verdict"))
    id_type = rows.schema["_id"].dataType.simpleString()
    for at in range(0, len(rules), RULES_PER_PASS):
        rows = rows.mapInArrow(_judge(rules[at : at + RULES_PER_PASS]), f"_id {id_type}, host string, path string, rule string, width int, verdict string")
    return rows.select(F.col("_id").alias(id_col), "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


def _judge(rules: list[Rule]):
    hosts_of = sorted({r.key for r in rules})
    place = {key: k for k, key in enumerate(hosts_of)}
    first: dict[tuple[int, str], Rule] = {}
    for r in rules:
        first.setdefault((place[r.key], r.path), r)
    paths_of: list[list[str]] = [[] for _ in hosts_of]
    for k, path in sorted(first):
        paths_of[k].append(path)
    outer, above = _nested(hosts_of), [_nested(paths) for paths in paths_of]

    def longest(urls: set[tuple[str, str]]) -> dict[tuple[str, str], Rule]:
        paths: dict[str, list[str]] = {}
        for host, path in urls:
            paths.setdefault(host, []).append(path)
        under: dict[int, list[str]] = {}  # the hosts inside each host key
        host_of = {host_key(host): host for host in paths}
        for key, k in _sweep(host_of, hosts_of, outer):
            while k >= 0:
                under.setdefault(k, []).append(host_of[key])
                k = outer[k]
        found: dict[tuple[str, str], Rule] = {}
        for k, hosts in under.items():
            at = dict(_sweep({p for host in hosts for p in paths[host]}, paths_of[k], above[k]))
            for host in hosts:
                for path in paths[host]:
                    if at[path] >= 0:
                        rule = first[k, paths_of[k][at[path]]]
                        old = found.get((host, path))
                        if old is None or rule.size > old.size:
                            found[host, path] = rule
        return found

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, hosts, paths, old, width, verdicts = (batch.column(k) for k in range(6))
            urls = list(zip(hosts.to_pylist(), paths.to_pylist(), strict=True))
            found = longest(set(urls))
            out, widths, said = [], [], []
            for url, rule, host, verdict in zip(urls, old.to_pylist(), width.to_pylist(), verdicts.to_pylist(), strict=True):
                new = found.get(url)
                if new is not None and (rule is None or new.size > (len(rule), host)):
                    rule, host, verdict = new.text, len(new.host), new.verdict
                out.append(rule)
                widths.append(host)
                said.append(verdict)
            yield pa.RecordBatch.from_arrays([ids, hosts, paths, pa.array(out, pa.string()), pa.array(widths, pa.int32()), pa.array(said, pa.string())], ["_id", "host", "path", "rule", "width", "verdict"])

    return judge
