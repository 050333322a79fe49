"""Secret scans with linking of credential parts, by DataFrame functions only.

Strong patterns (assigned values, access identifiers, long hexadecimal runs) always count. Weak candidates, which
alone are too common to report, count only together: a mixed-case token near an identifier or an endpoint, an
identifier-like token near a secret, an endpoint near both. The parts are joined by intervals: gaps of at
most ``SCOPE`` code points between spans, which meet in all buckets of that width that they touch.

Defined results: a null text is the empty text; documents without a finding have counts 0 and empty lists; repeated rows
have repeated results; rows with a null doc_id are scanned too; an empty table gives no rows; other columns are not read
(``masked`` keeps them, whatever their names). Rows meet their linked spans by an md5 digest of doc_id and text.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tokenmesh.llm.common import saved, whole_text
from tokenmesh.llm.scanning import Pattern, cut, listed, run_of, running

SCOPE = 160
_ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
#: The same for engines whose ``(?i)`` knows more letters than A-Z.
_ASSIGN_SQL = _ASSIGN.replace("(?i:", "(?:").replace("password|passwd|secret|token|api_?key", "|".join("".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in w) for w in ("password", "passwd", "secret", "token", "api_?key")))
ASSIGN = Pattern("assign", _ASSIGN.replace(r"\x20*", r"\x20*+").replace("-]+)", "-]++)"), _ASSIGN_SQL)
ACCESS = Pattern("access", "AKIA[A-Z0-9]{12,}+", "AKIA[A-Z0-9]{12,}", "AKIA")
HEX = Pattern("hex", *run_of("0-9a-f", 32))
IDENTIFIER = Pattern("identifier", *run_of("A-Z0-9", 16))
TOKEN = Pattern("token", *run_of("A-Za-z0-9+/_-", 24))
ENDPOINT = Pattern("endpoint", *(["(?:https?|postgres|mysql|amqp|redis|mongodb)://[A-Za-z0-9._~:/?#@!$&()*+,;=%-]+"] * 2), "://")
PATTERNS = (ASSIGN, ACCESS, HEX, IDENTIFIER, TOKEN, ENDPOINT)
ORDER = {p.name: k for k, p in enumerate(PATTERNS)}


def _kept(kind: str, s: Column) -> Column:
    """Whether a match counts as its kind at all."""
    v = s["value"]
    if kind == "assign":
        return F.char_length(F.regexp_extract(v, _ASSIGN, 1)) >= 8
    if kind == "identifier":
        return (s["end"] - s["start"] <= 32) & v.rlike("[A-Z]") & v.rlike("[0-9]") & ~v.startswith("AKIA")
    if kind == "token":
        return v.rlike("[A-Z]") & v.rlike("[a-z]") & v.rlike("[0-9]")
    return F.lit(True)


def _key(doc_id: Column, text: Column) -> Column:
    return F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("")), F.lit("|"), text))


def parts(docs: DataFrame) -> DataFrame:
    """(doc_id, key, and an array of (kind, ord, start, end) for each pattern) of every document."""
    rows = docs.select("doc_id", whole_text().alias("text"))
    rows = rows.select("doc_id", _key(F.col("doc_id"), F.col("text")).alias("key"), "text", *(p.matches(F.col("text")).alias(f"m_{p.name}") for p in PATTERNS))
    checked = lambda p: F.filter(p.placed(F.col("text"), F.col(f"m_{p.name}")), lambda s: _kept(p.name, s)).alias(p.name)
    spans = [checked(p) for p in PATTERNS]
    rows = rows.select("doc_id", "key", *spans)
    tag = lambda p: F.transform(p.name, lambda s: F.struct(F.lit(p.name).alias("kind"), F.lit(ORDER[p.name]).alias("ord"), s["start"].alias("start"), s["end"].alias("end")))
    return rows.select("doc_id", "key", *(tag(p).alias(p.name) for p in PATTERNS))


def _near(these: DataFrame, those: DataFrame) -> DataFrame:
    """The spans of the first table that have one of the second within the scope: the gap between them, if any, is that at most."""
    dealt = lambda more: F.explode(F.sequence(F.floor(F.col("start") / SCOPE) - more, F.floor(F.col("end") / SCOPE) + more))
    left = these.withColumn("bucket", dealt(0))
    right = those.select(F.col("key").alias("k"), F.col("start").alias("s"), F.col("end").alias("e"), dealt(1).alias("b"))
    near = (left["start"] - right["e"] <= SCOPE) & (right["s"] - left["end"] <= SCOPE)
    return left.join(right, (left["key"] == right["k"]) & (left["bucket"] == right["b"]) & near, "left_semi").drop("bucket").distinct()


def linked(found: DataFrame) -> DataFrame:
    """(key, kind, ord, start, end) of weak candidates whose complements are near."""
    of = lambda *kinds: reduce(DataFrame.union, (some.select("key", F.inline(k)) for k in kinds))
    roles = [F.size("token") + F.size("assign") + F.size("hex") > 0, F.size("identifier") + F.size("access") > 0, F.size("endpoint") > 0]
    some = found.where(sum(r.cast("int") for r in roles) > 1).dropDuplicates(["key"])
    secrets, identifiers, endpoints = of("token", "assign", "hex"), of("identifier", "access"), of("endpoint")
    return _near(of("token"), identifiers.union(endpoints)).union(_near(of("identifier"), secrets)).union(_near(_near(endpoints, secrets), identifiers))


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) of every document."""
    found = saved(parts(docs))
    extra = linked(found).groupBy("key").agg(F.collect_list(F.struct("kind", "ord", "start", "end")).alias("extra"))
    rows = found.select("doc_id", "key", F.concat("assign", "access", "hex").alias("base"), *(F.size(k).cast("long").alias(f"n_{k}") for k in ("assign", "access", "hex")))
    rows = rows.join(extra, "key", "left")
    both = F.concat("base", F.coalesce("extra", F.slice("base", 1, 0)))
    return rows.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(both).alias("spans"))


def masked(docs: DataFrame) -> DataFrame:
    """The documents with each stretch of found secrets replaced by the kind of its first one in brackets; n_chars follows the text."""
    found = saved(parts(docs))
    some = found.select("key", F.concat("assign", "access", "hex").alias("spans")).where(F.size("spans") > 0).dropDuplicates(["key"])
    weak = linked(found).groupBy("key").agg(F.collect_list(F.struct("kind", "ord", "start", "end")).alias("weak"))
    spans = some.join(weak, "key", "full").select("key", F.concat(F.coalesce("spans", F.slice("weak", 1, 0)), F.coalesce("weak", F.slice("spans", 1, 0))).alias("spans"))
    rows = docs.select(_key(docs["doc_id"], F.coalesce(docs["text"], F.lit(""))).alias("key"), F.struct(*(docs[f"`{c}`"] for c in docs.columns)).alias("row"))
    rows = rows.join(spans, "key", "left").select("row", F.array_sort(F.transform("spans", lambda s: F.struct(s["start"], s["ord"], s["end"], s["kind"]))).alias("spans"))
    rows = rows.withColumn("done", running(F.transform("spans", lambda s: s["end"]), F.greatest))  # how far the spans before reach
    text, fresh = F.coalesce("row.text", F.lit("")), lambda k: F.get("spans", k)["start"] >= F.get("done", k)
    heads = F.filter(F.sequence(F.lit(0), F.size("spans") - 1), fresh)  # the first span of each stretch
    rows = rows.withColumn("heads", F.when(F.col("spans").isNotNull(), heads))
    left = cut(text, F.transform("heads", lambda k: F.get("done", k)), F.transform("heads", lambda k: F.get("spans", k)["start"]))
    tail = F.get(cut(text, F.array(F.array_max(F.transform("spans", lambda s: s["end"]))), F.array(F.char_length(text))), F.lit(0))
    marks = F.zip_with(left, "heads", lambda t, k: F.concat(t, F.lit("["), F.get("spans", k)["kind"], F.lit("]")))
    rows = rows.withColumn("new", F.when(F.col("spans").isNotNull(), F.concat(F.array_join(marks, ""), tail)))
    put = {"text": F.coalesce("new", "row.text"), "n_chars": F.when(F.col("new").isNull(), F.col("row.n_chars")).otherwise(F.char_length("new").cast("long"))}
    return rows.select(*(put[c].alias(c) if c in put else F.col(f"row.`{c}`") for c in docs.columns))


def oracle() -> str:
    assign = _ASSIGN_SQL.replace("'", "''")
    kept = {
        "assign": f"length(regexp_extract(value, '{assign}', 1)) >= 8",
        "identifier": "length(value) <= 32 AND regexp_matches(value, '[A-Z]') AND regexp_matches(value, '[0-9]') AND NOT starts_with(value, 'AKIA')",
        "token": "regexp_matches(value, '[A-Z]') AND regexp_matches(value, '[a-z]') AND regexp_matches(value, '[0-9]')",
    }
    near = lambda kinds: f"EXISTS (SELECT 1 FROM spans o WHERE o.rid = s.rid AND o.kind IN ({kinds}) AND o.start - s.stop <= {SCOPE} AND s.start - o.stop <= {SCOPE})"
    secret, ident = near("'token', 'assign', 'hex'"), near("'identifier', 'access'")
    return f"""
WITH texts AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
spans AS ({" UNION ALL ".join(f"SELECT * FROM ({p.sql(ORDER[p.name])}) WHERE {kept.get(p.name, 'true')}" for p in PATTERNS)}),
told AS (SELECT * FROM spans s WHERE kind IN ('assign', 'access', 'hex')
  OR kind = 'token' AND ({ident} OR {near("'endpoint'")}) OR kind = 'identifier' AND {secret} OR kind = 'endpoint' AND {secret} AND {ident}),
lines AS (SELECT rid, kind, ord, start, kind || ':' || start || ':' || stop AS line, kind IN ('assign', 'access', 'hex') AS base FROM told)
SELECT doc_id, count(*) FILTER (kind = 'assign')::BIGINT AS n_assign, count(*) FILTER (kind = 'access')::BIGINT AS n_access, count(*) FILTER (kind = 'hex')::BIGINT AS n_hex,
  sha256(coalesce(string_agg(line, ',' ORDER BY start, ord) FILTER (base), '')) AS base_sha256,
  coalesce(string_agg(line, ',' ORDER BY start, ord), '') AS spans
FROM texts LEFT JOIN lines USING (rid) GROUP BY texts.rid, doc_id
"""
