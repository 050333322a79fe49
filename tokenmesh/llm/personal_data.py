"""Personal data by boosted trees over candidates, with DataFrame functions only.

Base rules (mail addresses, IPv4 addresses, payment cards, international phone numbers) always count. High-recall
generators propose further spans, which may overlap: number groups, loose mail addresses and account numbers. Boosted
trees judge each from its format and its context; calibrated thresholds, one per generator, select what counts. The
trees are fitted on the driver from made-up examples and evaluated as expressions.

Defined results: a null text is the empty text; documents without a finding have counts 0 and empty lists; repeated rows
have repeated results; rows with a null doc_id are scanned too; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import random
import re
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tokenmesh.llm.common import whole_text
from tokenmesh.llm.scanning import Pattern, listed

_LOCAL, _HOST, _ANY = "A-Za-z0-9._%+-", "A-Za-z0-9-", r"""^\x20\t\n\x0B\f\r@<>"'(),;"""
EMAIL = Pattern("email", rf"(?:\G|(?<![{_LOCAL}]))[{_LOCAL}]++@[{_HOST}]++(?:\.[{_HOST}]++)++", rf"[{_LOCAL}]+@[{_HOST}]+(?:\.[{_HOST}]+)+", "@")
IP = Pattern("ip", r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", ".")
CARD = Pattern("card", r"[0-9](?:[\x20-]?[0-9])++", r"[0-9](?:[\x20-]?[0-9])+")
PHONE = Pattern("phone", r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9][\x20().0-9-]+[0-9]", "+")
NUMBER = Pattern("number", r"[+(]?[0-9][\x20().0-9/-]{5,}[0-9]", r"[+(]?[0-9][\x20().0-9/-]{5,}[0-9]")
MAIL = Pattern("mail", rf"(?:\G|(?<![{_ANY}]))[{_ANY}]++@[{_ANY}]++", rf"[{_ANY}]+@[{_ANY}]+", "@")
ACCOUNT = Pattern("account", r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}", r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}")
BASE, GENERATED = (EMAIL, IP, CARD, PHONE), (NUMBER, MAIL, ACCOUNT)
ORDER = {p.name: k for k, p in enumerate((*BASE, *GENERATED))}
FEATURES = ("kind", "length", "digits", "signs", "plus", "dots", "groups", "longest", "cue", "other", "left", "right", "slashes")
CUE = "phone|tel|call|mobil|fax|contact|mail|account|iban|card|ssn|passport|kontakt|konto|tarjeta|carte|write to|reach"
OTHER = "version|order|invoice|isbn|price|total|page|year|no[.]|ref|build|item|date|code|usd|eur|[$#=]"
CONTEXT = 30


def _count(v: Column, drop: str) -> Column:
    return F.char_length(F.regexp_replace(v, drop, ""))


def features(kind: int, s: Column) -> list[Column]:
    """Numbers that the trees look at, of a candidate placed with its context."""
    v, before = s["value"], F.lower(s["before"])
    groups = F.filter(F.split(v, "[^0-9]+", -1), lambda g: g != "")
    flag = lambda c: c.cast("int")
    return [
        F.lit(kind), F.char_length(v), _count(v, "[^0-9]"), _count(v, "[A-Za-z0-9]"), flag(v.startswith("+")), _count(v, "[^.]"), F.size(groups),
        F.coalesce(F.array_max(F.transform(groups, F.char_length)), F.lit(0)), flag(before.rlike(CUE)), flag(before.rlike(OTHER)),
        flag(F.substring(before, -1, 1).rlike("[a-z0-9]")), flag(s["after"].rlike("[A-Za-z0-9]")), _count(v, "[^/]"),
    ]


def features_of(kind: int, before: str, v: str, after: str) -> list[int]:
    """The same numbers in Python, for fitting."""
    before = before[-CONTEXT:].lower()
    groups, n = re.findall("[0-9]+", v), lambda p: len(re.findall(p, v))
    return [kind, len(v), n("[0-9]"), n("[^A-Za-z0-9]"), int(v[:1] == "+"), n("[.]"), len(groups), max(map(len, groups), default=0), int(bool(re.search(CUE, before))),
            int(bool(re.search(OTHER, before))), int(bool(re.match("[a-z0-9]", before[-1:]))), int(bool(re.match("[A-Za-z0-9]", after[:1]))), n("/")]


def examples(n: int = 1500) -> tuple[np.ndarray, np.ndarray]:
    """Made-up candidates in context, and whether they are personal."""
    r = random.Random(11)
    d = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda: "".join(r.choice("aehinorst") for _ in range(r.randint(2, 8)))
    upper = lambda k: "".join(r.choice("ABCDEFGHKLMNPRSTUVWXYZ") for _ in range(k))
    yes = [
        (0, lambda: f"({d(3)}) {d(3)}-{d(4)}"), (0, lambda: f"{d(3)}-{d(3)}-{d(4)}"), (0, lambda: f"+{d(2)} {d(2)} {d(7)}"), (0, lambda: f"{d(3)}-{d(2)}-{d(4)}"), (0, lambda: " ".join(d(4) for _ in range(4))),
        (0, lambda: f"+1 ({d(3)}) {d(3)}-{d(4)}"), (0, lambda: f"0{d(3)}/{d(6)}"), (1, lambda: f"{word()}.ü{word()}@{word()}.de"), (1, lambda: f"{word()}{d(2)}@{word()}.example.com"), (1, lambda: f"{word()}@{word()}"), (2, lambda: f"DE{d(20)}"), (2, lambda: f"FR{d(12)}{upper(3)}{d(8)}"), (2, lambda: f"GB{d(2)}{upper(4)}{d(14)}"),
    ]
    no = [
        (0, lambda: d(r.randint(8, 14))), (0, lambda: f"{d(1)}.{d(2)}.{d(1)}.{d(3)}.{d(2)}"), (0, lambda: f"20{d(2)}-0{d(1)}-1{d(1)}"), (0, lambda: f"0{d(1)}/1{d(1)}/20{d(2)}"), (0, lambda: f"{d(1)} {d(3)} {d(3)}.{d(2)}"), (0, lambda: f"978-{d(1)}-{d(2)}-{d(6)}-{d(1)}"), (0, lambda: f"{d(3)}.{d(6)}"), (0, lambda: f"1 2 3 4 {d(1)} {d(1)} {d(1)}"), (0, lambda: " ".join(d(r.randint(2, 4)) for _ in range(r.randint(3, 5)))),
        (1, lambda: f"{{{word()}}}@{d(3)}"), (1, lambda: f"{word()}@{d(2)}.{d(2)}"), (1, lambda: f"--@{word()}"), (2, lambda: f"{upper(2)}{d(2)}{upper(14)}"), (2, lambda: f"{upper(2)}{d(2)}{upper(2)}{d(2)}{upper(9)}"),
    ]
    rows, labels = [], []
    for k in range(n):
        good = k % 2
        kind, make = r.choice(yes if good else no)
        cue = r.random() < (0.5 if good else 0.05)
        other = r.random() < (0.03 if good else 0.5)
        before = word() + " " + (r.choice(["phone ", "call me ", "contact: ", "account ", "card ", "mail "]) if cue else r.choice(["order ", "version ", "total $", "ref ", "code="]) if other else word() + " ")
        rows.append(features_of(kind, before, make(), r.choice([" ", ".", ",", "\n"])))
        labels.append(good)
    return np.array(rows, float), np.array(labels, float)


def _tree(x: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int) -> tuple | float:
    """A regression tree by second-order gain: (feature, threshold, below, above), or a leaf's value."""
    best = (1e-6, None)
    if depth:
        for f in range(x.shape[1]):
            values = np.unique(x[:, f])
            for t in (values[:-1] + values[1:]) / 2:
                low = x[:, f] <= t
                gain = sum(g[m].sum() ** 2 / (h[m].sum() + 1) for m in (low, ~low)) - g.sum() ** 2 / (h.sum() + 1)
                if gain > best[0] + 1e-9 and min(low.sum(), (~low).sum()) >= 8:
                    best = (gain, (f, float(t)))
    if best[1] is None:
        return round(float(0.3 * g.sum() / (h.sum() + 1)), 6)
    f, t = best[1]
    low = x[:, f] <= t
    return f, t, _tree(x[low], g[low], h[low], depth - 1), _tree(x[~low], g[~low], h[~low], depth - 1)


def _leaf(tree, row) -> float:
    while isinstance(tree, tuple):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree


@lru_cache(1)
def model(trees: int = 30, depth: int = 3, precision: float = 0.97) -> tuple[tuple, tuple[float, ...]]:
    """The trees, and for each generator the smallest sum of leaves whose held-out precision is high enough."""
    x, y = examples()
    held = np.arange(len(y)) % 3 == 0
    x_fit, y_fit, z, out = x[~held], y[~held], np.zeros((~held).sum()), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        out.append(_tree(x_fit, y_fit - p, p * (1 - p), depth))
        z += [_leaf(out[-1], row) for row in x_fit]
    score = np.array([sum(_leaf(t, row) for t in out) for row in x[held]])
    cuts = []
    for kind in range(len(GENERATED)):
        s, good = score[x[held][:, 0] == kind], y[held][x[held][:, 0] == kind]
        fit = [c for c in np.unique(s) if good[s >= c].mean() >= precision]
        cuts.append(round(float(min(fit, default=np.inf)) - 1e-4, 6))
    return tuple(out), tuple(cuts)


def _written(tree, name) -> str:
    if not isinstance(tree, tuple):
        return f"CAST({tree} AS DOUBLE)"
    return f"CASE WHEN {name(tree[0])} <= {tree[1]} THEN {_written(tree[2], name)} ELSE {_written(tree[3], name)} END"


def score_sql(name) -> str:
    """The sum of the trees as a SQL expression; name gives a feature's column."""
    return " + ".join(f"({_written(t, name)})" for t in model()[0])


def _luhn(digits: Column) -> Column:
    n = F.char_length(digits)
    place = lambda k: F.substring(digits, n - k, F.lit(1)).cast("int") * (1 + k % 2)
    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), lambda acc, k: acc + F.when(place(k) > 9, place(k) - 9).otherwise(place(k))) % 10 == 0


def _valid(kind: str, s: Column) -> Column:
    v = s["value"]
    digits = F.regexp_replace(v, "[^0-9]", "")
    if kind == "ip":
        return F.forall(F.split(v, "[.]", -1), lambda p: (F.char_length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.nullif(F.right(p, F.lit(3)), F.lit("")).cast("int"), F.lit(0)) <= 255))
    if kind == "card":
        return F.when(F.char_length(digits).between(16, 19), _luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.char_length(digits).between(8, 15)
    return F.lit(True)


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans) of every document."""
    text, kinds = F.col("text"), (*BASE, *GENERATED)
    rows = docs.select("doc_id", whole_text().alias("text"))
    rows = rows.select("doc_id", "text", *(p.matches(text).alias(f"m_{p.name}") for p in kinds))
    # Only numbers of 16 digits and more can be cards; the others need no place.
    rows = rows.withColumn("m_card", F.when(F.exists("m_card", lambda m: F.char_length(m) >= 16), F.col("m_card")).otherwise(F.slice("m_card", 1, 0)))
    rows = rows.select("doc_id", "text", *(p.placed(text, F.col(f"m_{p.name}"), CONTEXT if p in GENERATED else 0).alias(p.name) for p in kinds))
    tagged = lambda p, s: F.struct(F.lit(p.name).alias("kind"), F.lit(ORDER[p.name]).alias("ord"), s["start"].alias("start"), s["end"].alias("end"))
    checked = lambda p: F.transform(F.filter(p.name, lambda s: _valid(p.name, s)), lambda s: tagged(p, s)).alias(p.name)
    base = [checked(p) for p in BASE]
    cuts = model()[1]

    def judged(k: int, p: Pattern) -> Column:
        seen = F.transform(p.name, lambda s: F.struct(tagged(p, s).alias("span"), F.array(*(f.cast("double") for f in features(k, s))).alias("f")))
        return seen.alias(p.name)

    rows = rows.select("doc_id", *base, *(judged(k, p) for k, p in enumerate(GENERATED)))
    chosen = [F.expr(f"transform(filter({p.name}, c -> {score_sql(lambda f: f'c.f[{f}]')} >= {cuts[k]}), c -> c.span)").alias(p.name) for k, p in enumerate(GENERATED)]
    rows = rows.select("doc_id", *(p.name for p in BASE), F.concat(*chosen).alias("extra"))
    sure = F.concat(*(F.col(p.name) for p in BASE))
    by_kind = F.transform(sure, lambda s: F.struct(s["ord"], s["start"], s["end"], s["kind"]))
    whole = F.transform(F.concat(sure, "extra"), lambda s: F.struct(s["ord"], s["start"], s["end"], s["kind"]))
    return rows.select("doc_id", *(F.size(p.name).cast("long").alias(f"n_{p.name}") for p in BASE), F.sha2(listed(sure, by_kind), 256).alias("base_sha256"), listed(sure, whole).alias("spans"))


def oracle() -> str:
    digits = "regexp_replace(value, '[^0-9]', '', 'g')"
    luhn = f"""list_sum(list_transform(range(0, length({digits})), lambda k: CASE WHEN k % 2 = 1 AND substr({digits}, length({digits}) - k, 1)::INTEGER > 4
      THEN substr({digits}, length({digits}) - k, 1)::INTEGER * 2 - 9 ELSE substr({digits}, length({digits}) - k, 1)::INTEGER * (1 + k % 2) END)) % 10 = 0"""
    valid = {
        "ip": "len(list_filter(string_split(value, '.'), lambda p: length(ltrim(p, '0')) > 3 OR coalesce(nullif(ltrim(p, '0'), '')[-3:]::INTEGER, 0) > 255)) = 0",
        "card": f"CASE WHEN length({digits}) BETWEEN 16 AND 19 THEN {luhn} ELSE false END",
        "phone": f"length({digits}) BETWEEN 8 AND 15",
    }
    n = lambda drop: f"length(regexp_replace(value, '{drop}', '', 'g'))"
    groups = "list_filter(string_split_regex(value, '[^0-9]+'), lambda g: g <> '')"
    cols = [
        f"ord - {len(BASE)}", "length(value)", n("[^0-9]"), n("[A-Za-z0-9]"), "starts_with(value, '+')::INTEGER", n("[^.]"), f"len({groups})",
        f"coalesce(list_max(list_transform({groups}, lambda g: length(g))), 0)", f"regexp_matches(before, '{CUE}')::INTEGER", f"regexp_matches(before, '{OTHER}')::INTEGER",
        "regexp_matches(before[-1:], '[a-z0-9]')::INTEGER", "regexp_matches(substr(text, stop + 1, 1), '[A-Za-z0-9]')::INTEGER", n("[^/]"),
    ]
    cuts = model()[1]
    return f"""
WITH texts AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
base AS ({" UNION ALL ".join(f"SELECT rid, kind, ord, start, stop FROM ({p.sql(ORDER[p.name])}) WHERE {valid.get(p.name, 'true')}" for p in BASE)}),
proposed AS ({" UNION ALL ".join(p.sql(ORDER[p.name]) for p in GENERATED)}),
placed AS (SELECT p.*, text, lower(substr(text, greatest(start - {CONTEXT}, 0) + 1, least(start, {CONTEXT}))) AS before FROM proposed p JOIN texts USING (rid)),
seen AS (SELECT rid, kind, ord, start, stop, {", ".join(f"({c}) AS {f}" for c, f in zip(cols, (f"f{k}" for k in range(len(cols))), strict=True))} FROM placed),
chosen AS (SELECT rid, kind, ord, start, stop FROM seen WHERE {score_sql(lambda f: f"f{f}")} >= CASE f0 {" ".join(f"WHEN {k} THEN {c}" for k, c in enumerate(cuts))} END),
lines AS (SELECT *, kind || ':' || start || ':' || stop AS line FROM (FROM base UNION ALL FROM chosen))
SELECT doc_id, {", ".join(f"count(*) FILTER (kind = '{p.name}')::BIGINT AS n_{p.name}" for p in BASE)},
  sha256(coalesce(string_agg(line, ',' ORDER BY ord, start) FILTER (ord < {len(BASE)}), '')) AS base_sha256,
  coalesce(string_agg(line, ',' ORDER BY ord, start), '') AS spans
FROM texts LEFT JOIN lines USING (rid) GROUP BY texts.rid, doc_id
"""
