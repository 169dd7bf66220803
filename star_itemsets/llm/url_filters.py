"""URL filters: pattern rules found through their rarest literal token.

A pattern is literal text with ``||`` at the start (a host or one of its parent domains begins here),
``|`` at the end (the address ends here), ``*`` (anything) and ``^`` (a separator or the end). Every rule has
one index token, the literal token that the fewest addresses hold. A row's tokens fetch its candidate rules from
the index, and only these run their regular expression. The index is a literal inside the plan (its size is that
of the rule list, at most ``MAX_RULES`` rules), so judging needs no shuffle and no join; only the token counts
are aggregated.
"""

from __future__ import annotations

import json
import re
import zlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from star_itemsets.llm.common import let, lower_ascii

MAX_RULES = 20_000
_RULE = "token string, tier int, size int, action string, label string, regex string"


@dataclass(frozen=True)
class UrlRule:
    """``tier``: rules of a higher tier win; within a tier the longest pattern, then ``block``."""

    pattern: str
    action: str
    tier: int = 0

    @property
    def label(self) -> str:
        return self.pattern.removeprefix("||")

    @property
    def regex(self) -> str:
        body = self.pattern
        head = r"^(?:[^/?#]*\.)?" if body.startswith("||") else ""
        body = body.removeprefix("||")
        tail = "$" if body.endswith("|") else ""
        body = body.removesuffix("|")
        parts = {"*": "(?s:.*)", "^": "(?:[^A-Za-z0-9_.%-]|$)"}
        return head + "".join(parts.get(c, c if c.isalnum() else f"\\{c}" if ord(c) < 128 else c) for c in body) + tail

    @property
    def tokens(self) -> list[str]:
        """Literal tokens that every matching address holds whole."""
        body = self.pattern
        opened, closed = body.startswith("||"), body.endswith("|")
        body = body.removeprefix("||").removesuffix("|")
        out = []
        for m in re.finditer(r"[A-Za-z0-9]+", body):
            left = opened if m.start() == 0 else body[m.start() - 1] != "*" and ord(body[m.start() - 1]) < 128
            right = closed if m.end() == len(body) else body[m.end()] != "*" and ord(body[m.end()]) < 128
            if left and right:
                out.append(m[0].lower())
        return sorted(set(out))


#: The rules (host and path) that the query judges by first.
LISTED_RULES = tuple(
    UrlRule(f"||{place}", action, tier=1)
    for action, place in (("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/"))
)
#: Address patterns of advertising, gambling, adult and executable content.
PATTERN_RULES = tuple(
    UrlRule(p, "block")
    for p in ("^ads^", "^adserver^", "^banner^", "^casino^", "^poker^", "^porn^", "^xxx^", "^torrent^", "^wp-login.php^", "^click^track^", "^login^*^signup^", ".exe|")
)


def address(url: Column) -> tuple[Column, Column, Column]:
    """Host (A-Z lower-cased), path, and everything from the host on; all empty without ``://``."""
    start = F.coalesce(F.instr(url, "://"), F.lit(0))
    rest = F.when(start > 0, F.substring(url, start + 3, F.length(url))).otherwise("")
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    after = F.substring(rest, F.length(host) + 1, F.length(rest))
    return lower_ascii(host), F.regexp_extract(after, "^[^?#]*", 0), F.concat(lower_ascii(host), after)


def address_tokens(subject: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(lower_ascii(subject), F.lit("[a-z0-9]+"), 0))


def token_counts(pages: DataFrame, rules: tuple[UrlRule, ...], url: str) -> dict[str, int]:
    """In how many addresses each literal token of the rules occurs; the result is bounded by the rules."""
    known = sorted({t for r in rules for t in r.tokens})
    if not known:
        return {}
    held = F.array_intersect(address_tokens(address(F.col(url))[2]), F.array(*map(F.lit, known)))
    rows = pages.select(F.explode(held).alias("token")).groupBy("token").count().collect()
    return {t: 0 for t in known} | {r["token"]: r["count"] for r in rows}


def filter_urls(pages: DataFrame, rules: tuple[UrlRule, ...], url: str = "url", default: str = "allow", buckets: int = 512) -> DataFrame:
    """``pages`` with ``host``, ``path``, ``rule`` (of the first tier above 0), ``verdict`` and ``pattern_rule``.

    A null address or one without ``://`` has empty host and path, fits no rule and gets the default verdict.
    Repeated rows are judged alike; an empty table gives an empty table. Columns of ``pages`` named like an output
    column are replaced.
    """
    if len(rules) > MAX_RULES:
        raise ValueError(f"{len(rules)} rules; the index inside the plan holds {MAX_RULES} at most")
    counts = token_counts(pages, rules, url)
    index: list[list[dict]] = [[] for _ in range(buckets)]
    always: list[dict] = []
    for r in rules:
        entry = {"tier": r.tier, "size": len(r.label), "action": r.action, "label": r.label, "regex": r.regex}
        if r.tokens:
            rarest = min(r.tokens, key=lambda t: (counts[t], t))
            index[zlib.crc32(rarest.encode()) % buckets].append(entry | {"token": rarest})
        else:
            always.append(entry | {"token": ""})
    by_token = F.from_json(F.lit(json.dumps(index)), f"array<array<struct<{_as_struct(_RULE)}>>>")
    unindexed = F.from_json(F.lit(json.dumps(always)), f"array<struct<{_as_struct(_RULE)}>>")
    host, path, subject = address(F.col(url))

    def fetched(tokens: Column) -> Column:
        return F.flatten(F.transform(tokens, lambda t: F.filter(F.element_at(by_token, (F.crc32(t) % buckets + 1).cast("int")), lambda r: r["token"] == t)))

    def judged(s: Column) -> Column:
        fits = F.filter(F.concat(fetched(address_tokens(s)), unindexed), lambda r: F.rlike(s, r["regex"]))
        return F.array_max(F.transform(fits, lambda r: F.struct(r["tier"].alias("tier"), r["size"].alias("size"), r["action"].alias("action"), r["label"].alias("label"))))

    best = let(F.struct(let(subject, judged).alias("best")), lambda x: x["best"])
    return (
        pages.withColumns({"host": host, "path": path, "rule": best})
        .withColumns({"verdict": F.coalesce(F.col("rule.action"), F.lit(default)), "pattern_rule": F.when(F.col("rule.tier") == 0, F.col("rule.label"))})
        .withColumn("rule", F.when(F.col("rule.tier") > 0, F.col("rule.label")))
    )


def _as_struct(ddl: str) -> str:
    return ddl.replace(" ", ": ").replace(",:", ",")


def query(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return filter_urls(pages, LISTED_RULES + PATTERN_RULES).select("page_id", "host", "path", "rule", "verdict", "pattern_rule")


def oracle() -> str:
    """The same verdicts from plain conditions, without an index."""
    listed = [(r.label, r.action, *r.label.split("/", 1)) for r in sorted(LISTED_RULES, key=lambda r: (-len(r.label), r.action != "block"))]
    fits = [(f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '/{p}')", label, action) for label, action, h, p in listed]
    patterns = [(f"regexp_matches(subject, '{r.regex}')", r.label) for r in sorted(PATTERN_RULES, key=lambda r: (-len(r.label), -ord(r.label[0])))]
    rule = " ".join(f"WHEN {c} THEN '{label}'" for c, label, _ in fits)
    verdict = " ".join(f"WHEN {c} THEN '{a}'" for c, _, a in fits)
    pattern = "CASE " + " ".join(f"WHEN {c} THEN NULL" for c, _, _ in fits) + " " + " ".join(f"WHEN {c} THEN '{label}'" for c, label in patterns) + " END"
    return f"""
WITH a AS (SELECT page_id, CASE WHEN coalesce(strpos(url, '://'), 0) > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
b AS (SELECT page_id, rest, regexp_extract(rest, '^[^/?#]*') AS raw FROM a),
c AS (SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, substr(rest, length(raw) + 1) AS after FROM b),
d AS (SELECT page_id, host, regexp_extract(after, '^[^?#]*') AS path, host || after AS subject FROM c),
e AS (SELECT *, CASE {rule} END AS rule, CASE {verdict} END AS said, {pattern} AS pattern_rule FROM d)
SELECT page_id, host, path, rule, CASE WHEN said IS NOT NULL THEN said WHEN pattern_rule IS NOT NULL THEN 'block' ELSE 'allow' END AS verdict, pattern_rule FROM e"""
