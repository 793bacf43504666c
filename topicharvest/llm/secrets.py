"""Secret scans with corpus-wide ownership frequency, in DataFrame functions only.

A row's spans come from three base patterns. Beside them, long tokens that mix letters and digits are candidates. Every
candidate value, base or not, is counted over the whole corpus by distinct repositories and distinct owners (first
made distinct, then counted level by level, so that a value copied into a third of all rows meets no task whole). A value
seen with WIDE_OWNERS owners or more is a copied example, and so is one that more than one owner has, in WIDE_REPOSITORIES repositories
or more: a template that went around. Any other looks live, in however many repositories its one owner keeps it, and adds a span of kind
`live` unless a base span touches it. Values leave a row only as SHA-256.

Where a match stands follows from the texts between matches: split() gives them, regexp_extract_all() the matches.

Defined results: null text is empty; null owners count as one owner ""; repeated rows are repeated in the result and count
as one repository; ties don't arise, since spans are ordered by start, then kind; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, text_or_empty

# The base patterns. Runs that are long enough equal the long ones of all maximal runs.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
TOKEN = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}+"
KINDS = ("assign", "access", "hex", "live")
WIDE_OWNERS = 3
WIDE_REPOSITORIES = 10
MASK = "[SECRET]"

_SPAN = "struct<start:int,end:int,kind:int,value:string>"


def _let(value: str, name: str, body: str) -> str:
    """SQL: body with `name` bound to a value that is worked out once."""
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def _before(values: str, op: str) -> str:
    """SQL: for each element of an int array what `op` (of acc, x) makes of 0 and all elements before it, in order.

    Spark's fold copies what it has gathered at every step. Blocks of the square root of the size are gone through apart and
    their totals after that, so that an array of n costs n to the power of 1.5 steps, not n squared.
    """
    step = op.format(acc="acc.at", x="x")
    walk = f"(acc, x) -> named_struct('at', {step}, 'out', concat(acc.out, array(acc.at)))"
    fold = lambda some, start: f"aggregate({some}, named_struct('at', {start}, 'out', cast(array() as array<int>)), {walk}, acc -> acc.out)"
    total = f"aggregate(b, 0, (acc, x) -> {op.format(acc='acc', x='x')})"
    size = "cast(ceil(sqrt(size(vs))) as int)"
    blocks = f"transform(sequence(0, cast((size(vs) - 1) div n as int)), k -> slice(vs, k * n + 1, n))"
    flat = f"flatten(transform(bs, (b, k) -> {fold('b', 'get(starts, k)')}))"
    inner = _let(size, "n", _let(blocks, "bs", _let(fold(f"transform(bs, b -> {total})", "0"), "starts", flat)))
    return _let(values, "vs", f"if(size(vs) = 0, cast(array() as array<int>), {inner})")


#: SQL on a value w: long tokens that look made up have digits, letters and 8 different characters.
_MIXED = "regexp_like(w, '[0-9]') and regexp_like(w, '[A-Za-z]') and size(array_distinct(split(w, ''))) >= 8"


def _spans(pattern: str, kind: int, group: int = 0, test: str = "length(w) >= 6"):
    """Array of struct(start, end, kind, SHA-256 of the group), of all matches whose group w passes the test.

    A match starts after all matches and texts between matches that stand before it, and its own text in front.
    """
    p = _quoted(pattern)
    steps = "zip_with(m, slice(g, 1, size(m)), (a, b) -> length(a) + length(b))"
    place = "get(ends, i) + length(get(g, i))"
    spans = f"transform(v, (w, i) -> named_struct('start', {place}, 'end', {place} + length(get(m, i)), 'kind', {kind}, 'value', if({test}, sha2(w, 256), null)))"
    body = _let(_before(steps, "{acc} + {x}"), "ends", f"filter({spans}, s -> s.value is not null)")
    for name, value in (("v", f"regexp_extract_all(t, {p}, {group})"), ("g", f"split(t, {p}, -1)"), ("m", f"regexp_extract_all(t, {p}, 0)")):
        body = _let(value, name, body)
    return F.expr(f"if(t rlike {p}, {body}, cast(array() as array<{_SPAN}>))")


def _untouched() -> str:
    """SQL: the spans of `mixed` that no span of `base` (both in order of their starts) touches.

    Both are merged; a span is touched if a base span that starts before it ends within or behind it, or the next base span starts
    before its end. Long tokens don't overlap each other, so the next base span is the next of the merged ones that is one.
    """
    merged = _ordered("concat(base, mixed)")
    ends = _before("transform(u, s -> if(s.kind < 3, s.end, 0))", "greatest({acc}, {x})")
    # from behind, the least start of the base spans that follow: as a greatest value of what is left to a bound
    behind = _before("reverse(transform(u, s -> if(s.kind < 3, 2147483647 - s.start, 0)))", "greatest({acc}, {x})")
    found = "filter(transform(u, (s, i) -> if(s.kind = 3 and get(ends, i) <= s.start and 2147483647 - get(behind, size(u) - 1 - i) >= s.end, s, null)), s -> s is not null)"
    return _let(merged, "u", _let(ends, "ends", _let(behind, "behind", found)))


def _quoted(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _joined(spans: str):
    names = ", ".join(f"'{k}'" for k in KINDS)
    return F.expr(f"array_join(transform({spans}, s -> concat(element_at(array({names}), s.kind + 1), ':', s.start, ':', s.end)), ',')")


def _ordered(spans: str) -> str:
    return f"array_sort({spans}, (a, b) -> case when a.start <> b.start then a.start - b.start when a.kind <> b.kind then a.kind - b.kind else a.end - b.end end)"


def found_in(docs: DataFrame, key: str = "doc_id", text: str = "text", owner: str = "source", repository: str = "doc_id") -> DataFrame:
    """Per row: key, text_key, owner, repository, base (spans in order) and extra (candidates that no base span touches)."""
    t = docs.select(
        F.col(key).alias("key"), F.coalesce(F.col(owner).cast("string"), F.lit("")).alias("owner"), F.col(repository).cast("string").alias("repository"),
        text_or_empty(text).alias("t"),
    )
    t = t.withColumns({"text_key": F.xxhash64("t"), "assign": _spans(ASSIGN, 0, 2), "access": _spans(ACCESS, 1), "hex": _spans(HEX, 2), "mixed": _spans(TOKEN, 3, test=_MIXED)})
    t = t.withColumn("base", F.expr(_ordered("concat(assign, access, hex)")))
    t = t.withColumn("extra", F.expr(f"if(size(mixed) = 0 or size(base) = 0, mixed, {_untouched()})"))
    return t.select("key", "text_key", "owner", "repository", "base", "extra", F.size("assign").alias("n_assign"), F.size("access").alias("n_access"), F.size("hex").alias("n_hex"))


def ownership(found: DataFrame) -> DataFrame:
    """value, owners, repositories over the whole corpus."""
    each = found.select("owner", "repository", F.explode(F.expr("array_distinct(transform(concat(base, extra), s -> s.value))")).alias("value"))
    by_repository = each.groupBy("value", "owner", "repository").agg(F.lit(1).alias("one"))
    by_owner = by_repository.groupBy("value", "owner").agg(F.count(F.lit(1)).alias("n"))
    return by_owner.groupBy("value").agg(F.count(F.lit(1)).alias("owners"), F.sum("n").alias("repositories"))


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", owner: str = "source", repository: str = "doc_id", wide_owners: int = WIDE_OWNERS, wide_repositories: int = WIDE_REPOSITORIES) -> DataFrame:
    """Per row: key, text_key, base, spans (base and live ones in order), n_assign, n_access, n_hex, n_live, n_example."""
    found = cut(found_in(docs, key, text, owner, repository))
    stats = ownership(found)
    each = found.where(F.expr("size(base) + size(extra) > 0")).select("key", "text_key", F.expr("explode(concat(transform(base, s -> struct(true as is_base, s as s)), transform(extra, s -> struct(false as is_base, s as s))))").alias("x"))
    each = each.distinct()  # repeated rows once
    copied = (F.col("owners") >= wide_owners) | ((F.col("owners") > 1) & (F.col("repositories") >= wide_repositories))
    judged = each.withColumn("value", F.col("x.s.value")).join(stats, "value").select("key", "text_key", "x", (~copied).alias("live"))
    added = judged.groupBy("key", "text_key").agg(
        F.collect_list(F.when(F.col("live") & ~F.col("x.is_base"), F.col("x.s"))).alias("added"),
        F.count_if("live").alias("n_live"), F.count_if(~F.col("live")).alias("n_example"),
    )
    added = added.withColumnsRenamed({"key": "k", "text_key": "tk"})
    out = found.join(added, F.col("key").eqNullSafe(F.col("k")) & (F.col("text_key") == F.col("tk")), "left")
    return out.select(
        F.col("key").alias(key), "text_key", "base", F.expr(_ordered(f"concat(base, coalesce(added, cast(array() as array<{_SPAN}>)))")).alias("spans"),
        "n_assign", "n_access", "n_hex", F.coalesce("n_live", F.lit(0).cast("long")).alias("n_live"), F.coalesce("n_example", F.lit(0).cast("long")).alias("n_example"),
    )


def digest(scanned: DataFrame, key: str = "doc_id") -> DataFrame:
    return scanned.select(
        key, *(F.col(c).cast("long").alias(c) for c in ("n_assign", "n_access", "n_hex")),
        F.sha2(_joined("base"), 256).alias("base_sha256"), _joined("spans").alias("spans"), "n_live", "n_example",
    )


def redact(docs: DataFrame, scanned: DataFrame, key: str = "doc_id", text: str = "text", mask: str = MASK) -> DataFrame:
    """docs with every span of `scanned` masked. Only rows whose text can hold a span are joined; the others pass by."""
    may = F.expr(" or ".join(f"coalesce(`{text}`, '') rlike {_quoted(p)}" for p in (ASSIGN, ACCESS, HEX, TOKEN)))
    marks = scanned.where(F.size("spans") > 0).select(F.col(key).alias("__mark_key"), F.col("text_key").alias("__mark_text"), F.col("spans").alias("__spans")).dropDuplicates(["__mark_key", "__mark_text"])
    some = docs.where(may).join(marks, F.col(key).eqNullSafe(F.col("__mark_key")) & (F.xxhash64(text_or_empty(text)) == F.col("__mark_text")), "left")
    masked = f"""aggregate(__spans, named_struct('at', 0, 'out', ''),
        (a, s) -> if(s.start >= a.at,
            named_struct('at', s.end, 'out', concat(a.out, substring(`{text}`, a.at + 1, s.start - a.at), '{mask}')),
            named_struct('at', greatest(a.at, s.end), 'out', a.out)),
        a -> concat(a.out, substring(`{text}`, a.at + 1)))"""
    some = some.withColumn(text, F.expr(f"if(__spans is null, `{text}`, {masked})")).select(docs.columns)
    return docs.where(~may).select(docs.columns).unionByName(some)
