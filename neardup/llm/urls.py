"""URL filter: a trie over reversed host labels and path text, longest match decides.

A rule is (host, path, verdict). It fits its host and every subdomain of it when the
URL's path starts with the rule's path. The trie's upper levels are host labels from
the top-level domain down; below a host node hang path segments, the last of which
may be a partial segment. Of all fitting rules the one with most host labels wins,
then the one with the longest path; equal rules of both kinds block.

Defined results: a null URL or one without ``://`` has empty host and path; an empty
path fits only rules with an empty path; ports and user info stay part of the host.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_FOLD = str.maketrans(UPPER, LOWER)
#: Largest rule set that is shipped to every executor; larger sets go by join.
MAX_BROADCAST_RULES = 500_000


@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str  # allow or block

    @property
    def text(self) -> str:
        return self.host + self.path


def split_url(url: str | None) -> tuple[str, str]:
    """Host (A-Z folded) and path of a URL, both empty when there is no ``://``."""
    if url is None:
        return "", ""
    at = url.find("://")
    if at < 0:
        return "", ""
    rest = url[at + 3 :]
    cut = min((i for i in (rest.find("?"), rest.find("#")) if i >= 0), default=len(rest))
    rest = rest[:cut]
    slash = rest.find("/")
    host, path = (rest, "") if slash < 0 else (rest[:slash], rest[slash:])
    return host.translate(_FOLD), path


class UrlTrie:
    """Nested dictionaries; '' keys hold a node's rules, '/' keys its path branch."""

    def __init__(self, rules: Iterable[Rule]):
        self.root: dict = {}
        for rule in rules:
            self._add(rule)
        self._measure(self.root)

    def _measure(self, node: dict) -> None:
        """Stores with each node the lengths of its tails, longest first."""
        todo = [node]
        while todo:
            node = todo.pop()
            todo += [child for key, child in node.items() if isinstance(key, tuple)]
            if "tails" in node:
                node["lengths"] = sorted({len(t) for t in node["tails"]}, reverse=True)

    def _add(self, rule: Rule) -> None:
        node = self.root
        for label in reversed(rule.host.translate(_FOLD).split(".")):
            node = node.setdefault(("h", label), {})
        pieces = rule.path.split("/")
        for segment in pieces[:-1]:
            node = node.setdefault(("p", segment), {})
        tails = node.setdefault("tails", {})
        old = tails.get(pieces[-1])
        if old is None or rule.verdict == "block":
            tails[pieces[-1]] = rule

    @staticmethod
    def _deepest(node: dict, path: str) -> Rule | None:
        best = None
        rest = path
        while True:
            tails = node.get("tails")
            if tails:
                for n in node["lengths"]:
                    if n <= len(rest) and (hit := tails.get(rest[:n])) is not None:
                        best = hit
                        break
            segment, slash, after = rest.partition("/")
            if not slash or (nxt := node.get(("p", segment))) is None:
                return best
            node, rest = nxt, after

    def match(self, host: str, path: str) -> Rule | None:
        node, chain = self.root, []
        for label in reversed(host.split(".")):
            node = node.get(("h", label))
            if node is None:
                break
            chain.append(node)
        for node in reversed(chain):
            if (hit := self._deepest(node, path)) is not None:
                return hit
        return None


def judge(urls: DataFrame, rules: Iterable[Rule], id_col: str, url_col: str = "url", default: str = "allow") -> DataFrame:
    """id, host, path, rule, verdict of every row; rows of ``urls`` are never shuffled."""
    rules = list(rules)
    if len(rules) > MAX_BROADCAST_RULES:
        schema = "host string, path string, verdict string"
        table = urls.sparkSession.createDataFrame([(r.host, r.path, r.verdict) for r in rules], schema)
        return judge_by_join(urls, table, id_col, url_col, default)
    trie = urls.sparkSession.sparkContext.broadcast(UrlTrie(rules))
    narrow = urls.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url"))
    kind = dict(narrow.dtypes)["id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = trie.value
        for batch in batches:
            hosts, paths, names, verdicts = [], [], [], []
            for url in batch.column(1).to_pylist():
                host, path = split_url(url)
                rule = tree.match(host, path)
                hosts.append(host)
                paths.append(path)
                names.append(rule.text if rule else None)
                verdicts.append(rule.verdict if rule else default)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(x, pa.string()) for x in (hosts, paths, names, verdicts))],
                ["id", "host", "path", "rule", "verdict"],
            )

    out = narrow.mapInArrow(run, f"id {kind}, host string, path string, rule string, verdict string")
    return out.withColumnRenamed("id", id_col)


def url_parts(url):
    """Column forms of host and path, for the join path."""
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(F.substring_index(F.expr(f"substr({url}, instr({url}, '://') + 3)"), "?", 1), "#", 1)).otherwise("")
    host = F.translate(F.substring_index(rest, "/", 1), UPPER, LOWER)
    return host, F.expr("substr(_rest, length(_h) + 1)"), rest


def judge_by_join(urls: DataFrame, rules: DataFrame, id_col: str, url_col: str = "url", default: str = "allow") -> DataFrame:
    """Same result for rule sets beyond the broadcast bound: host suffixes equi-join the rules."""
    host, path, rest = url_parts("url")
    base = (
        urls.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url"))
        .withColumn("_n", F.monotonically_increasing_id())
        .withColumn("_rest", F.coalesce(rest, F.lit("")))
        .withColumn("_h", F.substring_index("_rest", "/", 1))
        .select("_n", "id", F.translate("_h", UPPER, LOWER).alias("host"), path.alias("path"))
    )
    suffixes = base.select(
        "*", F.explode(F.expr(r"transform(sequence(1, size(split(host, '\\.'))), i -> array_join(slice(split(host, '\\.'), -i, i), '.'))")).alias("suffix")
    )
    table = rules.select(F.translate("host", UPPER, LOWER).alias("suffix"), F.col("path").alias("rule_path"), F.col("verdict").alias("rule_verdict"))
    hits = (
        suffixes.join(table, "suffix")
        .where(F.expr("startswith(path, rule_path)"))
        .groupBy("_n")
        .agg(
            F.max(
                F.struct(
                    F.size(F.split("suffix", r"\.")).alias("a"), F.length("rule_path").alias("b"), (F.col("rule_verdict") == "block").alias("c"),
                    F.concat("suffix", "rule_path").alias("rule"), F.col("rule_verdict").alias("verdict"),
                )
            ).alias("best")
        )
    )
    return base.join(hits, "_n", "left").select(
        F.col("id").alias(id_col), "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict")
    )
