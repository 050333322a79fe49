"""Matches of regular expressions with their places, by built-in functions only.

Places are code points. A pattern's matches are its leftmost non-overlapping ones; what stands between them,
split by the same pattern, gives their places. Java patterns carry guards (look-behind, possessive quantifiers)
that change no match but keep long runs of characters from being tried again at each place.

Running sums and cuts are made in stretches of bounded length, so that time grows with the number of matches and the
length of the text, not with their product.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

PLACED = "array<struct<start:int,end:int,value:string,before:string,after:string>>"
#: Elements of a stretch in running sums, and code points of a stretch of text.
STRETCH, CHARS = 64, 4096
INTS = "cast(array() as array<int>)"


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is computed once; inside functions of arrays, expressions would be computed for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def running(numbers: Column, step: Callable[[Column, Column], Column]) -> Column:
    """For each whole number of an array, step (a sum or a maximum) over 0 and all numbers before it."""

    def over(a: Column) -> Column:
        zero = F.struct(F.lit(0).alias("at"), F.expr(INTS).alias("out"))
        add = lambda acc, x: F.struct(step(acc["at"], x).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out"))
        inside = lambda first: F.aggregate(F.sequence(first, F.least(first + STRETCH, F.size(a)) - 1), zero, lambda acc, i: add(acc, F.get(a, i)))
        parts = F.transform(F.sequence(F.lit(0), F.size(a) - 1, F.lit(STRETCH)), inside)

        def joined(p: Column) -> Column:
            heads = F.aggregate(p, zero, lambda acc, x: add(acc, x["at"]))["out"]
            return F.flatten(F.zip_with(p, heads, lambda x, head: F.transform(x["out"], lambda n: step(head, n))))

        return bound(parts, joined)

    return F.when(F.size(numbers) > 0, bound(numbers, over)).otherwise(F.expr(INTS))


def cut(text: Column, starts: Column, ends: Column) -> Column:
    """The stretches text[start:end] in code points, for arrays of starts and ends."""
    parts = F.regexp_extract_all(text, F.lit(f"(?s).{{1,{CHARS}}}"), F.lit(0))

    def piece(b: Column, k: Column) -> Column:
        first, last = F.get(b["starts"], k), F.get(b["ends"], k)
        i, j = F.floor(first / CHARS).cast("int"), F.floor(last / CHARS).cast("int")
        at = lambda n: F.coalesce(F.get(b["parts"], n), F.lit(""))
        head = F.substring(at(i), first - i * CHARS + 1, F.lit(CHARS))
        middle = F.array_join(F.slice(b["parts"], i + 2, F.greatest(j - i - 1, F.lit(0))), "")
        within = F.substring(at(i), first - i * CHARS + 1, F.greatest(last - first, F.lit(0)))
        return F.when(j <= i, within).otherwise(F.concat(head, middle, F.substring(at(j), F.lit(1), last - j * CHARS)))

    whole = F.struct(parts.alias("parts"), starts.alias("starts"), ends.alias("ends"))
    each = lambda b: F.transform(F.sequence(F.lit(0), F.size(b["starts"]) - 1), lambda k: piece(b, k))
    return F.when(F.size(starts) > 0, bound(whole, each)).otherwise(F.expr("cast(array() as array<string>)"))


@dataclass(frozen=True)
class Pattern:
    name: str
    java: str  # guarded, for Spark
    plain: str  # the same matches without guards, for SQL engines whose time is linear anyway
    needs: str = ""  # a string that every match holds

    def matches(self, text: Column) -> Column:
        all_of = F.regexp_extract_all(text, F.lit(self.java), F.lit(0))
        return F.when(F.contains(text, F.lit(self.needs)), all_of).otherwise(F.array().cast("array<string>")) if self.needs else all_of

    def placed(self, text: Column, matches: Column, context: int = 0) -> Column:
        """Matches with start and end, up to ``context`` code points before and the one behind; the text is split only if there are any."""

        def spans(b: Column) -> Column:
            sizes = F.struct(b["gaps"].alias("gaps"), b["matches"].alias("matches"), F.transform(b["gaps"], F.char_length).alias("g"), F.transform(b["matches"], F.char_length).alias("m"))

            def placed(z: Column) -> Column:
                firsts = running(F.transform(z["matches"], lambda _, k: F.get(z["g"], k) + F.get(z["m"], k)), lambda x, y: x + y)
                back = lambda k: F.sequence(F.greatest(k - context, F.lit(0)), k)  # matches have a character at least
                lead = lambda k: F.array_join(F.transform(back(k), lambda j: F.concat(F.when(j > 0, F.right(F.get(z["matches"], j - 1), F.lit(context))).otherwise(""), F.right(F.get(z["gaps"], j), F.lit(context)))), "")
                behind = lambda k: F.substring(F.concat(F.left(F.coalesce(F.get(z["gaps"], k + 1), F.lit("")), F.lit(1)), F.left(F.coalesce(F.get(z["matches"], k + 1), F.lit("")), F.lit(1))), 1, 1)

                def one(first: Column, k: Column) -> Column:
                    start = first + F.get(z["g"], k)
                    near = (F.right(lead(k), F.lit(context)), behind(k)) if context else (F.lit(""), F.lit(""))
                    return F.struct(start.alias("start"), (start + F.get(z["m"], k)).alias("end"), F.get(z["matches"], k).alias("value"), near[0].alias("before"), near[1].alias("after"))

                return F.transform(firsts, one)

            return bound(sizes, placed)

        both = F.struct(F.split(text, self.java, -1).alias("gaps"), matches.alias("matches"))
        return F.when(F.size(matches) > 0, bound(both, spans)).otherwise(F.expr(f"cast(array() as {PLACED})"))

    def sql(self, order: int) -> str:
        """A SELECT of (rid, kind, ord, start, stop, value) from the view texts (rid, text)."""
        p = self.plain.replace("'", "''")
        return f"""SELECT rid, '{self.name}' AS kind, {order} AS ord, before AS start, before + length(value) AS stop, value FROM (
    SELECT rid, m[i] AS value, (list_sum(list_transform(s[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0))::INTEGER AS before
    FROM (SELECT rid, m, s, unnest(range(1, len(m) + 1)) AS i FROM (
      SELECT rid, regexp_extract_all(text, '{p}') AS m, string_split_regex(text, '{p}') AS s FROM texts WHERE regexp_matches(text, '{p}'))))"""


def run_of(chars: str, at_least: int) -> tuple[str, str]:
    """Java and plain forms of maximal runs of a character class."""
    return f"(?<![{chars}])[{chars}]{{{at_least},}}+", f"[{chars}]{{{at_least},}}"


def listed(spans: Column, order: Column | None = None) -> Column:
    """kind:start:end of structs (kind, ord, start, end), comma-joined, by start then kind, or by the given sort key."""
    key = order if order is not None else F.transform(spans, lambda s: F.struct(s["start"], s["ord"], s["end"], s["kind"]))
    return F.array_join(F.transform(F.array_sort(key), lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
