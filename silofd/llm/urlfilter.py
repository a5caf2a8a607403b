"""URL filter: a trie over reversed host labels, each host node holding a second trie over path text cut at
slashes; of the rules that fit, the one with the longest text (host and path together) wins, of two equally long ones
that with the longer host.

Semantics. A rule fits its host and every subdomain when the url's path starts with the rule's path; a last
path segment without a closing slash is a prefix. A null url, or one without ``://``, has an empty host and
path and fits no rule. Hosts compare with A-Z lower-cased, ports and user info as written. Two rules for the same host and
path must agree, whatever the number of rules. Repeated rows give repeated rows; other columns are not read.

Size. A trie is shipped inside a task's closure only up to ``block_rules`` rules. A longer list is cut into blocks, each a trie and a
pass of its own over the rows, which carry the best rule so far; the verdicts are the same.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from .common import arrow_map

BLOCK_RULES = 200_000
DEFAULT_VERDICT = "allow"


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @classmethod
    def parse(cls, verdict: str, pattern: str) -> Rule:
        host, slash, rest = pattern.partition("/")
        if verdict not in ("allow", "block") or not host or not slash:
            raise ValueError(f"bad rule {verdict} {pattern!r}")
        return cls(verdict, host.lower(), slash + rest)

    @property
    def text(self) -> str:
        return self.host + self.path

    @property
    def rank(self) -> tuple[int, int]:
        return len(self.text), len(self.host)


def split_url(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path of a url, by the first ``://``."""
    _, mark, rest = (url or "").partition("://")
    if not mark:
        return "", ""
    end = min((i for i in map(rest.find, "?#") if i >= 0), default=len(rest))
    rest = rest[:end]
    host, slash, path = rest.partition("/")
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in host), slash + path


class RuleTrie:
    """Nested dicts. Host node: label -> node, key ``None`` -> path trie. Path trie: whole segment (with its
    slash) -> node, ``True`` -> the rule that ends here, ``False`` -> {prefix: rule} of open last segments."""

    def __init__(self, rules: list[Rule]) -> None:
        self.root: dict = {}
        for rule in rules:
            node = self.root
            for label in reversed(rule.host.split(".")):
                node = node.setdefault(label, {})
            node = node.setdefault(None, {})
            *whole, tail = rule.path[1:].split("/")
            for segment in whole:
                node = node.setdefault(segment, {})
            node.setdefault(False, {})[tail] = rule

    @staticmethod
    def _in_path(node: dict, path: str) -> Rule | None:
        best, segments = None, path[1:].split("/")
        for k, segment in enumerate(segments):
            if ends := node.get(False):
                for n in range(len(segment), -1, -1):
                    if (rule := ends.get(segment[:n])) is not None:
                        best = rule
                        break
            node = node.get(segment) if k + 1 < len(segments) else None
            if node is None:
                break
        return best

    def match(self, host: str, path: str) -> Rule | None:
        best, node = None, self.root
        if not host or not path:
            return None
        for label in reversed(host.split(".")):
            if (node := node.get(label)) is None:
                break
            if (paths := node.get(None)) and (rule := self._in_path(paths, path)) and (best is None or rule.rank > best.rank):
                best = rule
        return best


def agreed(rules: list[Rule]) -> list[Rule]:
    """The distinct rules; raises when two of them contradict each other."""
    said: dict[tuple[str, str], Rule] = {}
    for rule in rules:
        if said.setdefault((rule.host, rule.path), rule).verdict != rule.verdict:
            raise ValueError(f"contradicting rules for {rule.text}")
    return list(said.values())


def judge(pages: DataFrame, rules: list[Rule], id_col: str = "page_id", url_col: str = "url", default: str = DEFAULT_VERDICT, block_rules: int = BLOCK_RULES) -> DataFrame:
    """One row per page: id, host, path, rule (text or null), verdict."""
    rules = agreed(rules)
    kind = pages.schema[id_col].dataType.simpleString()
    schema = f"{id_col} {kind}, host string, path string, rule string, verdict string, rank_text int, rank_host int"

    def split(ids: list, urls: list) -> dict[str, list]:
        parts = [split_url(u) for u in urls]
        none = [None] * len(ids)
        return {id_col: ids, "host": [h for h, _ in parts], "path": [p for _, p in parts], "rule": none, "verdict": [default] * len(ids), "rank_text": none, "rank_host": none}

    def block(trie: RuleTrie):
        def work(ids: list, hosts: list, paths: list, texts: list, verdicts: list, *ranks: list) -> dict[str, list]:
            out = {id_col: ids, "host": hosts, "path": paths, "rule": list(texts), "verdict": list(verdicts), "rank_text": list(ranks[0]), "rank_host": list(ranks[1])}
            for k, (host, path, a, b) in enumerate(zip(hosts, paths, *ranks, strict=True)):
                if (rule := trie.match(host, path)) and (a is None or rule.rank > (a, b)):
                    out["rule"][k], out["verdict"][k] = rule.text, rule.verdict
                    out["rank_text"][k], out["rank_host"][k] = rule.rank
            return out

        return work

    judged = arrow_map(pages, [id_col, url_col], schema, split)
    for at in range(0, len(rules), block_rules):
        judged = arrow_map(judged, judged.columns, schema, block(RuleTrie(rules[at : at + block_rules])))
    return judged.drop("rank_text", "rank_host")
