"""URL filters: stated host-and-path rules first, then association rules mined from labelled URLs.

FP-growth finds frequent sets of URL tokens and a label; a set is a rule for the label if its confidence is high enough
and no part of it says the same as surely. An inverted index from each rule's rarest token finds the rules of a URL.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, documents

#: The stated rules (verdict, host, path).
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
SUPPORT = 0.002
CONFIDENCE = 0.6
DEFAULT = "allow"

_URL = re.compile(r"(?s).*?://([^/?#]*)([^?#]*)")
_UPPER = {c: c + 32 for c in range(65, 91)}
_DIGITS = re.compile(r"[0-9]+")
_SPLIT = re.compile(r"[/._-]+")


def split_url(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path; both empty for null or without ``://``."""
    found = _URL.match(url) if url else None
    return (found[1].translate(_UPPER), found[2]) if found else ("", "")


def url_tokens(host: str, path: str) -> list[str]:
    """Distinct tokens: host labels, the last label with its place, path words; digits are one token per length."""
    labels = [x for x in host.split(".") if x]
    out = {f"h:{x}" for x in labels} | ({f"t:{labels[-1]}"} if labels else set())
    for i, part in enumerate(x for x in _SPLIT.split(path) if x):
        part = _DIGITS.sub(lambda m: f"#{min(len(m[0]), 9)}", part)
        out.add(f"p:{part}" if i else f"f:{part}")
    return sorted(out)


def stated_rule(rules, host: str, path: str) -> tuple[str, str] | None:
    """(rule, verdict) of the longest stated rule that fits the host or a parent of it and the path's beginning."""
    best = None
    for verdict, rule_host, rule_path in rules:
        if (host == rule_host or host.endswith("." + rule_host)) and path.startswith(rule_path):
            text = rule_host + rule_path
            if best is None or len(text) > len(best[0]):
                best = (text, verdict)
    return best


@dataclass
class TokenRules:
    """Mined rules behind an inverted index: rarest token to [(antecedent, label, confidence, support)]; ``same`` leads from
    a token to the one that stands for it in the rules."""

    index: dict[str, list] = field(default_factory=dict)
    default: str = DEFAULT
    same: dict[str, str] = field(default_factory=dict)

    @classmethod
    def of(cls, rules: list[tuple[frozenset, str, float, float]], default: str = DEFAULT, same: dict[str, str] | None = None) -> TokenRules:
        seen: dict[str, int] = {}
        for tokens, *_ in rules:
            for token in tokens:
                seen[token] = seen.get(token, 0) + 1
        index: dict[str, list] = {}
        for rule in rules:
            index.setdefault(min(rule[0], key=lambda t: (seen[t], t)), []).append(rule)
        return cls(index, default, same or {})

    def judge(self, tokens: list[str]) -> tuple[str, float | None]:
        """Label and confidence of the surest rule; then the longer, the more frequent, and the first label."""
        have = {self.same.get(t, t) for t in tokens}
        fits = [r for t in have for r in self.index.get(t, ()) if r[0] <= have]
        if not fits:
            return self.default, None
        best = min(fits, key=lambda r: (-r[2], -len(r[0]), -r[3], r[1]))
        return best[1], best[2]


def together(labelled: DataFrame, least: int) -> dict[str, str]:
    """Tokens of ``least`` rows or more, each with the first of the tokens that stand in exactly the same rows.

    Rows are told apart by their tokens; two 64-bit hashes and the count of a token's rows stand for the set of them. A
    row has few tokens, so there are at most its mean length times rows / ``least`` of them.
    """
    kinds = labelled.groupBy("tokens").agg(F.count(F.lit(1)).alias("n"))
    each = kinds.select("n", F.xxhash64("tokens").alias("a"), F.xxhash64(F.lit(1), "tokens").alias("b"), F.explode(F.array_distinct("tokens")).alias("token"))
    places = each.groupBy("token").agg(F.sum("n").alias("n"), F.bit_xor("a").alias("a"), F.bit_xor("b").alias("b")).where(F.col("n") >= least)
    first: dict[tuple, str] = {}
    return {r.token: first.setdefault((r.n, r.a, r.b), r.token) for r in sorted(places.collect(), key=lambda r: r.token)}


def pruned(found: DataFrame) -> list[tuple[frozenset, str, float, float]]:
    """Rules that no rule for the same label with fewer of their tokens matches in confidence.

    From the shortest on, executors test each length against the kept shorter rules; only kept rules reach the driver.
    """
    kept: list[tuple[frozenset, str, float, float]] = []
    longest = found.agg(F.max(F.size("antecedent"))).first()[0] or 0
    for size in range(1, longest + 1):
        shorter = found.sparkSession.sparkContext.broadcast(TokenRules.of(kept))

        def run(batches, shorter=shorter):
            index = shorter.value.index
            for batch in batches:
                rows = zip(*(c.to_pylist() for c in batch.columns))
                new = [not any(r[1] == label and r[2] >= sure and r[0] <= set(own) for t in own for r in index.get(t, ())) for own, label, sure, _ in rows]
                yield batch.filter(pa.array(new, pa.bool_()))

        layer = found.where(F.size("antecedent") == size).mapInArrow(run, found.schema)
        kept += [(frozenset(r.antecedent), r.label, r.confidence, r.support) for r in layer.collect()]
    return kept


def mine(labelled: DataFrame, support: float = SUPPORT, confidence: float = CONFIDENCE) -> TokenRules:
    """Rules from rows of (tokens array, label string). No rows or no frequent set: the default alone.

    Tokens that always stand together are mined as one item: a rule with any of them says the same.
    """
    rows = labelled.count()
    if not rows:
        return TokenRules.of([])
    mark = "label="
    first = together(labelled, math.ceil(support * rows))

    def run(batches):
        for batch in batches:
            items = [[*sorted({first[t] for t in own if t in first}), mark + label] for own, label in zip(*(c.to_pylist() for c in batch.columns))]
            yield pa.RecordBatch.from_arrays([pa.array(items, pa.list_(pa.string()))], names=["items"])

    baskets = labelled.select("tokens", "label").mapInArrow(run, "items array<string>")
    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=confidence).fit(baskets)
    found = model.associationRules.where(F.col("consequent")[0].startswith(mark) & ~F.exists("antecedent", lambda t: t.startswith(mark)))
    label = F.substring(F.col("consequent")[0], len(mark) + 1, 1 << 30).alias("label")
    written = cut(found.select("antecedent", label, "confidence", "support"), "rules")
    return TokenRules.of(pruned(written), same={t: f for t, f in first.items() if t != f})


def parsed(pages: DataFrame, rules=RULES) -> DataFrame:
    """url to host, path, tokens, rule and verdict (null without a stated rule), beside the columns of ``pages`` asked for."""
    schema = "page_id long, host string, path string, tokens array<string>, rule string, verdict string"

    def run(batches):
        for batch in batches:
            urls = [split_url(u) for u in batch.column(1).to_pylist()]
            found = [stated_rule(rules, *u) or (None, None) for u in urls]
            arrays = [
                batch.column(0),
                pa.array([u[0] for u in urls], pa.string()),
                pa.array([u[1] for u in urls], pa.string()),
                pa.array([url_tokens(*u) for u in urls], pa.list_(pa.string())),
                pa.array([f[0] for f in found], pa.string()),
                pa.array([f[1] for f in found], pa.string()),
            ]
            yield pa.RecordBatch.from_arrays(arrays, names=["page_id", "host", "path", "tokens", "rule", "verdict"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url").mapInArrow(run, schema)


def judged(pages: DataFrame, model: TokenRules, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, and confidence of the mined rule where one decided.

    A null url, or one without ``://``, has an empty host and path and gets the default; repeated rows are judged each; an
    empty table gives no rows.
    """
    shared = pages.sparkSession.sparkContext.broadcast(model)  # pruned rules only
    schema = "page_id long, host string, path string, rule string, verdict string, confidence double"

    def run(batches):
        model = shared.value
        for batch in batches:
            _, host, path, tokens, rule, verdict = batch.columns
            said = [(v, None) if v else model.judge(t) for t, v in zip(tokens.to_pylist(), verdict.to_pylist())]
            arrays = [batch.column(0), host, path, rule, pa.array([s[0] for s in said], pa.string()), pa.array([s[1] for s in said], pa.float64())]
            yield pa.RecordBatch.from_arrays(arrays, names=["page_id", "host", "path", "rule", "verdict", "confidence"])

    return parsed(pages, rules).mapInArrow(run, schema)


def op8_url_rules(spark, sf_dir: str) -> DataFrame:
    """Every page; the stated rules label the URLs they fit, and the rules mined from those judge the rest."""
    pages = documents(spark, sf_dir, "pages").select("page_id", "url")
    labelled = parsed(pages).where(F.col("verdict").isNotNull()).select("tokens", F.col("verdict").alias("label"))
    return judged(pages, mine(labelled))
