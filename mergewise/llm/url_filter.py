"""URL filtering by pattern rules that are indexed by their rarest literal token.

Each rule is a regular expression with the literal tokens that every URL it fits must hold. Token frequencies over
all URLs choose each rule's rarest token as its index key. A URL's own tokens fetch candidate rules from a two-level
literal table, and only those candidates run their expressions. The whole decision is one projection without a
shuffle, so hot hosts and repeated rows cost nothing extra. Rule sets beyond INLINE_RULES, too large for an expression, are joined by token
with each distinct target instead; both ways decide alike.

Rules are site rules (host and subdomains, path prefix), words, and lines of a pattern syntax: * stands for anything, ^ for one character that is no
letter, digit, "_", "-", "." or "%" (or the end), | at an end for the start or end of the target, || for the start of the host or of one of its
labels; @@ in front makes an exception. Patterns do not care for case. Site rules win over exceptions, these over other rules, then the longer rule,
then the earlier one.

Defined cases: a null URL or one without "://" has empty host and path and gets the default verdict unless a rule
fits the empty string; rules without any complete literal token are candidates for every URL; an empty rule set gives
the default verdict everywhere; repeated rows each keep a result row; columns other than the id and URL are not read.
"""

from __future__ import annotations

import re
import string
import zlib
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rules that fit into the query itself; larger sets are joined.
INLINE_RULES = 1_000
#: Tiers, from the weakest: words and patterns, exceptions, site rules (the only ones whose names are returned as rule).
PATTERN, EXCEPTION, SITE = 0, 1, 2
_SPLIT = "[^a-z0-9]+"


@dataclass(frozen=True)
class Rule:
    """tokens: lower-case runs of a-z and 0-9 that the target of every URL it fits holds between other characters. Higher tier, then longer name, wins."""

    name: str
    verdict: str
    pattern: str
    tokens: tuple[str, ...]
    tier: int = SITE


def site_rule(verdict: str, host: str, path: str) -> Rule:
    """Fits the host and its subdomains where the path starts with path. A path's last token may be cut short, so it indexes only if a delimiter ends it."""
    tokens = [t for t in re.split(_SPLIT, host) if t]
    tokens += [t for t in re.split(_SPLIT, re.sub(r"[a-z0-9]+$", "", path.lower())) if t]
    return Rule(host + path, verdict, rf"^(?:[^/]*\.)?{re.escape(host)}(?=$|/){re.escape(path)}", tuple(tokens))


def word_rule(verdict: str, word: str) -> Rule:
    """Fits any URL that holds the word between delimiters."""
    return Rule(word, verdict, rf"(?:^|[^A-Za-z0-9])(?i:{re.escape(word)})(?:$|[^A-Za-z0-9])", (word.lower(),) if re.fullmatch("[A-Za-z0-9]+", word) else tuple(t for t in re.split(_SPLIT, word.lower()) if t), PATTERN)


def pattern_rule(line: str) -> Rule:
    """A line of the pattern syntax: blocks, or with @@ in front makes an exception. Its tokens are those that literal characters, ^ or an anchor enclose."""
    allow = line.startswith("@@")
    body = line[2:] if allow else line
    host, start, end = body.startswith("||"), body.startswith("|") and not body.startswith("||"), body.endswith("|") and body.strip("|") != ""
    core = body[2 if host else 1 if start else 0 : len(body) - (1 if end else 0)]
    rx = "".join(".*" if c == "*" else r"(?:[^\w\-.%]|$)" if c == "^" else re.escape(c) for c in core)
    rx = (r"^(?:[^/]*\.)?" if host else "^" if start else "") + rx + ("$" if end else "")
    low = core.lower()
    tokens = []
    for m in re.finditer("[a-z0-9]+", low):
        left = low[m.start() - 1] if m.start() else ("|" if host or start else "*")
        right = low[m.end()] if m.end() < len(low) else ("|" if end else "*")
        if left != "*" and right != "*" and left.isascii() and right.isascii():
            tokens.append(m[0])
    return Rule(line, "allow" if allow else "block", f"(?i){rx}", tuple(tokens), EXCEPTION if allow else PATTERN)


def url_parts(url):
    """(host, path): host between the first :// and / ? # with A-Z lowered, path from there to ? or #."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    raw = F.regexp_extract(F.coalesce(rest, F.lit("")), "^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(F.coalesce(rest, F.lit("")), F.length(raw) + 1, F.length(url)), "^[^?#]*", 0)
    return F.translate(raw, string.ascii_uppercase, string.ascii_lowercase), F.coalesce(path, F.lit(""))


def _tokens(target):
    return F.array_distinct(F.split(F.translate(target, string.ascii_uppercase, string.ascii_lowercase), _SPLIT))


def token_frequencies(urls: DataFrame, rules: list[Rule]) -> dict[str, int]:
    """URLs that hold each rule token; at most one row for each token of the rules reaches the driver."""
    words = sorted({t for r in rules for t in r.tokens})
    if not words:
        return {}
    found = urls.select(F.explode(_tokens(F.col("_target"))).alias("t")).where(F.col("t").isin(words)).groupBy("t").count()
    return {r["t"]: r["count"] for r in found.collect()}


def index_keys(rules: list[Rule], seen: dict[str, int]) -> list[str]:
    """The rarest literal token of each rule ('' for none): lowest frequency, then longest, then first in order."""
    return [min(r.tokens, key=lambda t: (seen.get(t, 0), -len(t), t)) if r.tokens else "" for r in rules]


def filter_urls(df: DataFrame, id_col: str, url_col: str, rules: list[Rule], default: str = "allow", inline_rules: int = INLINE_RULES) -> DataFrame:
    """id, host, path, rule (winning site rule or null), verdict, reason (winning rule of any tier or null)."""
    host, path = url_parts(F.col("_url"))
    base = df.select(F.col(id_col).alias("_id"), F.col(url_col).alias("_url")).withColumns({"_host": host, "_path": path})
    base = base.withColumn("_target", F.concat("_host", "_path"))
    keys = index_keys(rules, token_frequencies(base, rules))
    made = [(k, r.tier, len(r.name), i, r.name, r.verdict, r.pattern) for i, (k, r) in enumerate(zip(keys, rules))]
    if len(made) <= inline_rules:
        best = _best_inline(made)
        out = base.withColumn("_best", best) if best is not None else base.withColumn("_best", F.lit(None).cast("struct<tier:int,name:string,verdict:string>"))
    else:
        out = _best_joined(base, made)
    return out.select(
        F.col("_id").alias(id_col), F.col("_host").alias("host"), F.col("_path").alias("path"),
        F.when(F.col("_best.tier") == SITE, F.col("_best.name")).alias("rule"),
        F.coalesce(F.col("_best.verdict"), F.lit(default)).alias("verdict"), F.col("_best.name").alias("reason"),
    )


def _struct(rule: tuple):
    names = ("tier", "length", "order", "name", "verdict", "pattern")
    values = (rule[1], rule[2], -rule[3], *rule[4:])
    return F.struct(*(F.lit(v).alias(n) for n, v in zip(names, values)))


def _best_inline(made: list[tuple]):
    if not made:
        return None
    width = max(1, len({m[0] for m in made}) // 2)
    table: list[dict[str, list]] = [{} for _ in range(width)]
    for m in made:
        if m[0]:
            table[zlib.crc32(m[0].encode()) % width].setdefault(m[0], []).append(_struct(m))
    kind = "struct<tier:int,length:int,order:int,name:string,verdict:string,pattern:string>"
    maps = [F.create_map(*(x for k, v in part.items() for x in (F.lit(k), F.array(*v)))) if part else F.create_map().cast(f"map<string,array<{kind}>>") for part in table]
    always = [_struct(m) for m in made if not m[0]]
    slots = F.array(*maps)
    fetched = F.transform(_tokens(F.col("_target")), lambda t: F.try_element_at(F.element_at(slots, (F.crc32(t.cast("binary")) % width + 1).cast("int")), t))
    near = F.flatten(F.filter(fetched, lambda x: x.isNotNull()))
    if always:
        near = F.concat(near, F.array(*always))
    return F.array_max(F.filter(near, lambda r: F.rlike(F.col("_target"), r["pattern"])))


def _best_joined(base: DataFrame, made: list[tuple]) -> DataFrame:
    """Rules as a table joined on the index token; decisions are made once for each distinct target and joined back."""
    spark = base.sparkSession
    table = spark.createDataFrame([(m[0], m[1], m[2], -m[3], *m[4:]) for m in made], "key string, tier int, length int, order int, name string, verdict string, pattern string")
    asked = base.select("_target").distinct().withColumn("key", F.explode(F.array_union(_tokens(F.col("_target")), F.array(F.lit("")))))
    hit = asked.join(table, "key").where(F.rlike("_target", F.col("pattern"))).groupBy("_target").agg(F.max(F.struct("tier", "length", "order", "name", "verdict", "pattern")).alias("_best"))
    return base.join(hit, "_target", "left")
