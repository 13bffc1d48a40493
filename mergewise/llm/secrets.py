r"""Secret scanning with corpus-wide ownership frequency.

Pattern spans are found by splitting each whole text at the matches: the lengths of the gaps and matches add up to
code-point (and byte) positions, so everything stays in JVM expressions. Running sums are made block by block, so that a text with
very many matches does not copy its spans again and again; masking cuts the text's bytes once and joins the pieces. Besides the fixed base kinds, wider kinds (provider
prefixes, web tokens, key blocks, long mixed words) give candidates. All candidates are hashed and aggregated over the
corpus by distinct owners and repositories: a value that many owners hold, or many repositories of few owners, is a
copied example; one that few of both hold and that looks random is live. The method adds the live candidates' spans to the base spans; base spans stay.
Key blocks and web tokens are long and hold runs and short words by chance or by format, so they are placeholders only if
such parts are half of the value or more.

Hot values are de-duplicated by (value, owner, repository) before they are counted, with map-side combination.
Defined cases: a null text counts as empty; a null owner or repository is an owner or repository of its own; repeated
rows each keep a result; overlapping spans of different kinds are all kept; no candidates gives zero counts and the
hash of the empty string; whole texts of any length are read; ids of any type may repeat or be null; other columns are not read, and
masking returns all columns whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.column import Column

from mergewise.llm.common import free_name, stage

# The base kinds (kind, pattern, group that is measured, least length of that group).
BASE = (
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]{16,}+", 0, 20),
    ("hex", r"[0-9a-f]{24,}+", 0, 24),
)
#: Kinds that only count when ownership says live.
WIDER = (
    ("provider", r"\b(?:gh[pousr]_[A-Za-z0-9]{20,}|xox[abprs]-[A-Za-z0-9-]{10,}|sk_live_[A-Za-z0-9]{10,}|AIza[A-Za-z0-9_-]{30,})", 0, 1),
    ("jwt", r"\beyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 1),
    ("keyblock", r"-----BEGIN [A-Z ]*PRIVATE KEY-----[A-Za-z0-9+/=\s]+-----END [A-Z ]*PRIVATE KEY-----", 0, 1),
    ("mixed", r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]{0,40}[0-9])(?=[^A-Z]{0,40}[A-Z])(?=[^a-z]{0,40}[a-z])[A-Za-z0-9+/_-]{32,}+", 0, 32),
)
_SPAN = "array<struct<kind:string,rank:int,start:int,stop:int,from:int,to:int,value:string>>"
#: Words that mark a value as a placeholder.
PLACEHOLDERS = r"(?i)(example|sample|dummy|changeme|your[_-]?|xxxx|placeholder|test|(.)\2{5,})"
#: Distinct repositories from which a value is a copied example however few owners hold it.
EXAMPLE_REPOS = 20
#: Kinds too long for one placeholder word to tell, and the frame around key blocks.
LONG_KINDS = ("jwt", "keyblock")
_FRAME = r"-----[A-Z ]+-----"


def looks_random(s: Column) -> Column:
    """Whether a span's value is no placeholder."""
    body = F.regexp_replace(s["value"], _FRAME, "")
    left = F.regexp_replace(body, PLACEHOLDERS, "")
    return F.when(s["kind"].isin(*LONG_KINDS), 2 * F.length(left) > F.length(body)).otherwise(~s["value"].rlike(PLACEHOLDERS))


def let(value: Column, f) -> Column:
    """f(value) with value computed once, wherever f uses it."""
    return F.transform(F.array(value), f)[0]


def running(values: Column, op) -> Column:
    """Inclusive running op (a sum or a maximum of numbers not below 0) of an array, by blocks of about the square root of its size."""
    nothing = F.array().cast("array<int>")

    def plain(xs):
        start = F.struct(F.lit(0).alias("at"), nothing.alias("all"))
        return F.aggregate(xs, start, lambda acc, x: let(op(acc["at"], x), lambda y: F.struct(y.alias("at"), F.concat(acc["all"], F.array(y)).alias("all"))), lambda acc: acc["all"])

    def blocks(xs):
        size = F.greatest(F.lit(1), F.ceil(F.sqrt(F.size(xs).cast("double"))).cast("int"))
        return F.transform(F.sequence(F.lit(0), ((F.size(xs) - 1) / size).cast("int")), lambda i: F.slice(xs, i * size + 1, size))

    def whole(xs):
        inner = F.transform(blocks(xs), plain)
        return let(inner, lambda parts: let(plain(F.transform(parts, lambda p: F.element_at(p, -1))), lambda last: F.flatten(
            F.transform(parts, lambda p, i: let(F.coalesce(F.get(last, i - 1), F.lit(0)), lambda before: F.transform(p, lambda x: op(before, x)))))))

    return let(values, lambda xs: F.when(F.size(xs) == 0, nothing).otherwise(whole(xs)))


def spans(text: Column, kind: str, rank: int, pattern: str, group: int, least: int) -> Column:
    """Leftmost non-overlapping matches as (kind, rank, start, stop, from, to, value), in code points (start, stop) and bytes (from, to), short ones dropped."""
    lit = F.lit(pattern)
    add = lambda a, b: a + b

    def placed(gaps, whole, measure):
        """(start, stop) of each match, from the lengths of the gaps before the matches and of the matches."""
        steps = F.zip_with(F.slice(gaps, 1, F.size(whole)), whole, lambda g, m: measure(g) + measure(m))
        return F.zip_with(running(steps, add), whole, lambda end, m: F.struct((end - measure(m)).alias("a"), end.alias("z")))

    def made(gaps, whole):
        inner = F.regexp_extract_all(text, lit, F.lit(group)) if group else whole
        both = F.zip_with(placed(gaps, whole, F.length), placed(gaps, whole, F.octet_length), lambda p, q: F.struct(p["a"].alias("start"), p["z"].alias("stop"), q["a"].alias("from"), q["z"].alias("to")))
        return F.zip_with(both, inner, lambda p, v: F.struct(F.lit(kind).alias("kind"), F.lit(rank).alias("rank"), p["start"].alias("start"), p["stop"].alias("stop"), p["from"].alias("from"), p["to"].alias("to"), v.alias("value")))

    found = let(F.split(text, pattern, -1), lambda gaps: let(F.regexp_extract_all(text, lit, F.lit(0)), lambda whole: made(gaps, whole)))
    kept = F.filter(found, lambda s: F.length(s["value"]) >= least)
    return F.when(F.rlike(text, lit), kept).otherwise(F.array().cast(_SPAN)).cast(_SPAN)


def find_candidates(df: DataFrame, id_col: str, text_col: str, owner_col: str, repo_col: str) -> DataFrame:
    """One row for each input row: _id, _owner, _repo, _fp (text fingerprint), base and wider spans. Only slim columns go on."""
    text = F.coalesce(F.col("_text"), F.lit(""))
    slim = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.col(owner_col).cast("string").alias("_owner"), F.col(repo_col).cast("string").alias("_repo"))
    base = F.concat(*(spans(text, k, i, p, g, n) for i, (k, p, g, n) in enumerate(BASE)))
    wide = F.concat(*(spans(text, k, len(BASE) + i, p, g, n) for i, (k, p, g, n) in enumerate(WIDER)))
    return slim.select("_id", "_owner", "_repo", F.xxhash64(text).alias("_fp"), F.array_sort(base, lambda a, b: _order(a, b)).alias("base"), wide.alias("wide"))


def _order(a: Column, b: Column) -> Column:
    return F.when(a["start"] != b["start"], a["start"] - b["start"]).otherwise(a["rank"] - b["rank"])


def ownership(candidates: DataFrame) -> DataFrame:
    """value hash -> distinct owners and repositories over the corpus, by map-side combined de-duplication."""
    rows = candidates.where((F.size("base") > 0) | (F.size("wide") > 0)).select("_owner", "_repo", F.explode(F.concat("base", "wide")).alias("s")).select("_owner", "_repo", F.sha2(F.col("s.value"), 256).alias("value_hash"))
    once = rows.groupBy("value_hash", "_owner", "_repo").agg(F.lit(1).alias("one"))
    first = once.groupBy("value_hash", "_owner").agg(F.count("one").alias("repos"))
    return first.groupBy("value_hash").agg(F.count(F.lit(1)).alias("owners"), F.sum("repos").alias("repos"))


def copied(example_owners: int, example_repos: int) -> Column:
    """Whether ownership marks a value as a copied example."""
    return (F.col("owners") >= example_owners) | (F.col("repos") >= example_repos)


def scan_secrets(df: DataFrame, id_col: str, text_col: str, owner_col: str, repo_col: str, example_owners: int = 3, example_repos: int = EXAMPLE_REPOS) -> DataFrame:
    """id, base spans, live wider spans, all spans in order, and the numbers of copied examples and live values among all candidates.

    example_owners, example_repos: distinct owners, or distinct repositories over all owners, from which a value counts as a widely copied example.
    """
    found = stage(find_candidates(df, id_col, text_col, owner_col, repo_col), "secrets")
    with_any = found.where((F.size("base") > 0) | (F.size("wide") > 0)).select("_id", "_fp", F.explode(F.concat("base", "wide")).alias("s")).distinct().withColumn("value_hash", F.sha2(F.col("s.value"), 256))
    owned = stage(ownership(found), "owned")
    placed = with_any.join(owned, "value_hash").select(
        "_id", "_fp", "s",
        (~copied(example_owners, example_repos) & looks_random(F.col("s"))).alias("live"),
        copied(example_owners, example_repos).alias("example"),
    )
    by_doc = placed.groupBy("_id", "_fp").agg(
        F.collect_list(F.when(F.col("live") & (F.col("s.rank") >= len(BASE)), F.col("s"))).alias("added"),
        F.count_if("live").alias("n_live"), F.count_if("example").alias("n_example"),
    ).select(F.col("_id").alias("_jid"), F.col("_fp").alias("_jfp"), "added", "n_live", "n_example")
    out = found.join(by_doc, F.col("_id").eqNullSafe(F.col("_jid")) & (F.col("_fp") == F.col("_jfp")), "left")
    added = F.coalesce("added", F.array().cast(_SPAN))
    return out.select(
        F.col("_id").alias(id_col), "base", F.array_sort(F.concat("base", added), _order).alias("spans"),
        F.coalesce("n_live", F.lit(0)).alias("n_live"), F.coalesce("n_example", F.lit(0)).alias("n_example"),
    )


def span_text(spans_col: str) -> Column:
    """kind:start:stop of every span, comma-joined."""
    return F.concat_ws(",", F.transform(spans_col, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))))


def mask_secrets(df: DataFrame, id_col: str, text_col: str, owner_col: str, repo_col: str, example_owners: int = 3, example_repos: int = EXAMPLE_REPOS) -> DataFrame:
    """df with base and live secrets in text_col replaced by <SECRET>; widely copied examples among the wider kinds stay.

    Decisions join back by id and text fingerprint; rows without secrets keep their text, nulls stay null.
    """
    scanned = find_candidates(df, id_col, text_col, owner_col, repo_col)
    found = stage(scanned.where((F.size("base") > 0) | (F.size("wide") > 0)), "secrets")
    owned = stage(ownership(found), "owned")
    rows = found.select("_id", "_fp", F.explode(F.concat("base", "wide")).alias("s")).distinct().withColumn("value_hash", F.sha2(F.col("s.value"), 256))
    kept = rows.join(owned, "value_hash").where((F.col("s.rank") < len(BASE)) | (~copied(example_owners, example_repos) & looks_random(F.col("s"))))
    names = df.columns
    key, print_, cut, own = (free_name(df, n) for n in ("_jid", "_jfp", "_cut", "_own"))
    by_doc = kept.groupBy("_id", "_fp").agg(F.array_sort(F.collect_list("s"), _order).alias("all")).select(F.col("_id").alias(key), F.col("_fp").alias(print_), F.col("all").alias(cut))
    joined = df.withColumn(own, F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))).join(by_doc, F.col(id_col).eqNullSafe(F.col(key)) & (F.col(own) == F.col(print_)), "left")
    text = F.col(text_col)

    def cut_out(raw, ends):
        """The bytes between the spans (merged where they overlap; ends: the furthest end so far) with a mark for each."""
        before = lambda i: F.coalesce(F.get(ends, i - 1), F.lit(0))
        heads = F.filter(F.transform(F.col(cut), lambda s, i: F.struct(before(i).alias("a"), s["from"].alias("z"), i.alias("i"))), lambda h: (h["i"] == 0) | (h["z"] >= h["a"]))
        pieces = F.transform(heads, lambda h: F.concat(F.substring(raw, h["a"] + 1, h["z"] - h["a"]).cast("string"), F.lit("<SECRET>")))
        last = F.element_at(ends, -1)
        return F.concat(F.array_join(pieces, ""), F.substring(raw, last + 1, F.length(raw)).cast("string"))

    masked = let(text.cast("binary"), lambda raw: let(running(F.transform(F.col(cut), lambda s: s["to"]), F.greatest), lambda ends: cut_out(raw, ends)))
    return joined.withColumn(text_col, F.when(F.col(cut).isNotNull(), masked).otherwise(text)).select(*names)
