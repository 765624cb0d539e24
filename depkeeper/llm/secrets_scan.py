"""Secret scans in DataFrame functions only: strong patterns, and weak parts that are linked.

Strong patterns (assignments, access keys, long hex runs) are reported wherever
they match. A match's place follows from the lengths of the matches before it and
of the text between them, which splitting by the same pattern gives.

Weak parts are names of accounts, long mixed strings and endpoints, which alone
mean little. They are linked within scopes: a part is reported only if parts of
complementary roles (identifier, secret, endpoint; strong matches count too)
are within ``SCOPE`` code points, from the end of one to the start of the other.
Texts are cut into ranges as wide as the scope; each range keeps the first start
and the last end by role of the parts that reach into it, and a part meets the
ranges that it and its scope cover, so the interval join is linear in the parts
and their lengths.

Defined results: a null text counts as empty; repeated rows are scanned each; an
empty table gives an empty result; spans are in code points, the end exclusive;
columns other than id and text are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import materialise

#: Code points between parts that belong together, at most.
SCOPE = 256

#: The strong patterns, as given.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
#: A maximal run of at least 24 hex digits, and an access key of at least 20 characters: the same spans as matching the run and dropping short ones.
LONG_HEX = r"(?<![0-9a-f])[0-9a-f]{24,}"
LONG_ACCESS = r"AKIA[A-Z0-9]{16,}"

#: Weak parts: identifiers, secrets, endpoints.
ACCOUNT = r"""(?i:user(?:_?name)?|login|account|client_?id|access_?key(?:_?id)?)["']?\x20*[:=]\x20*["']?[A-Za-z0-9@._-]{3,}"""
MIXED = r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]*[0-9])(?=[A-Z0-9+/_-]*[a-z])(?=[a-z0-9+/_-]*[A-Z])[A-Za-z0-9+/_-]{32,}={0,2}"
ENDPOINT = r"""[a-z][a-z0-9+.-]{1,15}://[^\x20\x09-\x0D"'<>|]{4,}"""

KINDS = ("assign", "access", "hex", "account", "mixed", "endpoint")
ROLES = ("identifier", "secret", "endpoint")
_ROLE_OF = {"assign": "secret", "access": "identifier", "hex": "secret", "account": "identifier", "mixed": "secret", "endpoint": "endpoint"}


def _matches(text: Column, kind: str, pattern: str, maybe: Column, group: int | None = None, least: int = 0) -> Column:
    """Structs (kind, pos, gap, len, ok) of the matches in order: gap is the text between a match and the one before."""
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    checked = whole if group is None else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    zipped = F.arrays_zip(F.split(text, pattern, -1).alias("between"), whole.alias("match"), checked.alias("checked"))
    found = F.transform(
        F.filter(zipped, lambda x: x["match"].isNotNull()),
        lambda x, i: F.struct(
            F.lit(KINDS.index(kind)).alias("kind"), i.alias("pos"), F.length(x["between"]).alias("gap"), F.length(x["match"]).alias("len"), (F.length(x["checked"]) >= least).alias("ok")
        ),
    )
    return F.when(maybe & F.rlike(text, F.lit(pattern)), found)


def _found(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One row per document with its matches, in one pass over the texts."""
    text = F.col("text")
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    always = F.lit(True)
    each = [
        _matches(text, "assign", ASSIGN, always, 2, 6),
        _matches(text, "access", LONG_ACCESS, F.contains(text, F.lit("AKIA"))),
        _matches(text, "hex", LONG_HEX, always),
        _matches(text, "account", ACCOUNT, F.contains(text, F.lit(":")) | F.contains(text, F.lit("="))),
        _matches(text, "mixed", MIXED, F.rlike(text, F.lit("[A-Za-z0-9+/_-]{32}"))),
        _matches(text, "endpoint", ENDPOINT, F.contains(text, F.lit("://"))),
    ]
    kind = "array<struct<kind:int,pos:int,gap:int,len:int,ok:boolean>>"
    none = F.array().cast(kind)
    return docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.concat(*(F.coalesce(m.cast(kind), none) for m in each)).alias("matches"))


def _ranges(first, last, scope: int) -> Column:
    """The ranges from the one of a code point to that of another."""
    return F.explode(F.sequence(F.floor(first / scope), F.floor(last / scope)))


def link_parts(spans: DataFrame, scope: int = SCOPE) -> DataFrame:
    """(row, kind, start, end) of all matches -> the weak ones whose complementary parts are in scope."""
    role = F.element_at(F.array(*(F.lit(ROLES.index(_ROLE_OF[k])) for k in KINDS)), F.col("kind") + 1)
    held = spans.select("row", role.alias("role"), "start", "end", _ranges(F.col("start"), F.col("end") - 1, scope).alias("range"))
    only = lambda i, c: F.when(F.col("role") == i, F.col(c))
    near = held.groupBy("row", "range").agg(*(f(only(i, c)).alias(f"{r}_{c}") for i, r in enumerate(ROLES) for f, c in ((F.min, "start"), (F.max, "end"))))
    weak = spans.where(F.col("kind") >= 3).select("row", "kind", "start", "end", _ranges(F.col("start") - scope, F.col("end") + scope, scope).alias("range"))
    there = lambda r: F.coalesce((F.col(f"{r}_start") <= F.col("end") + scope) & (F.col(f"{r}_end") >= F.col("start") - scope), F.lit(False))
    has = weak.join(near, ["row", "range"]).groupBy("row", "kind", "start", "end").agg(*(F.max(there(r)).alias(r) for r in ROLES))
    own = F.element_at(F.array(*(F.lit(_ROLE_OF[k]) for k in KINDS)), F.col("kind") + 1)
    linked = F.when(own == "identifier", F.col("secret")).when(own == "secret", F.col("identifier") | F.col("endpoint")).otherwise(F.col("identifier") & F.col("secret"))
    return has.where(linked).select("row", "kind", "start", "end")


def scan(docs: DataFrame, scope: int = SCOPE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row, doc_id, spans): row numbers the rows, spans is an array of (kind, start, end) in order."""
    found = materialise(_found(docs, id_col, text_col), "secret-matches")
    matches = found.where(F.size("matches") > 0).select("row", F.inline("matches"))
    upto = W.partitionBy("row", "kind").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    spans = matches.withColumn("end", F.sum(F.col("gap") + F.col("len")).over(upto)).where("ok").select("row", "kind", (F.col("end") - F.col("len")).alias("start"), "end")
    spans = materialise(spans, "secret-spans")
    reported = spans.where(F.col("kind") < 3).unionByName(link_parts(spans, scope))
    listed = reported.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("start", "kind", "end"))).alias("list"))
    names = F.array(*map(F.lit, KINDS))
    out = F.transform("list", lambda s: F.struct(F.element_at(names, s["kind"] + 1).alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    return found.select("row", "doc_id").join(listed, "row", "left").select("row", "doc_id", F.coalesce(out, F.array().cast("array<struct<kind:string,start:bigint,end:bigint>>")).alias("spans"))


def secret_report(docs: DataFrame, scope: int = SCOPE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_assign, n_access, n_hex, base_sha256, spans as kind:start:end, comma-joined."""
    written = lambda a: F.array_join(F.transform(a, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    base = F.filter("spans", lambda s: s["kind"].isin(*KINDS[:3]))
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return scan(docs, scope, id_col, text_col).select("doc_id", *map(count, KINDS[:3]), F.sha2(written(base), 256).alias("base_sha256"), written(F.col("spans")).alias("spans"))
