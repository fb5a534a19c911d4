"""Removal of repeated runs of lines, by winnowing, in DataFrame functions only.

Lines that hold only spaces aren't counted.  The hashes of k = 2 adjacent lines are the grams; of every window of w = 2
grams the least one (the last of equals) is the window's fingerprint, and a document keeps each selected position once,
so about two in three of its grams travel.  A run of t = w + k - 1 = 3 lines that stands in two places has the same
fingerprint in both, whatever surrounds it; so a run can only be repeated if its fingerprint was selected at two positions
or more.  The positions are joined on that and each match is extended by a line to either side, which gives the runs of t
lines that hold it; those are compared as a whole, and all but the earliest place of each (smaller doc_id, then earlier
line) are marked.  Marked runs that overlap or touch make up the match at its full length.  A longer guarantee would let
larger windows thin more, but would miss runs of three lines.

Three short lines can be less than one long line, so the guaranteed length may count words as well: runs of one and two
lines with enough words are their own fingerprints and are compared along with the runs of three.

Hot lines: fingerprints and runs are pre-aggregated before the shuffle (a count, a least place), and the joins against
these small results are plain equi-joins, whose hot keys AQE splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

T_LINES = 3
#: Words from which the corpus pipeline takes a repeated run of fewer lines for a match.
T_WORDS = 50


def _numbered_hashes(text: str) -> str:
    """SQL for the hashes of the counted lines of a text, in order."""
    return f"transform(filter(split({text}, '\\n', -1), x -> trim(x) <> ''), x -> xxhash64(x))"


def _short_runs(df: DataFrame, words: int) -> DataFrame:
    """_d, _i, _n, _run: the runs of _n = 1 and 2 counted lines that are long enough for so many words: no line has
    more than half its characters and one.  The words themselves are only counted where a run is repeated."""
    sizes = "transform(filter(split(_t, '\\n', -1), x -> trim(x) <> ''), x -> length(x))"
    lines = df.select("_d", F.expr(_numbered_hashes("_t")).alias("_h"), F.expr(sizes).alias("_c")).where("_d is not null and size(_h) > 0")
    one = f"transform(filter(sequence(0, size(_h) - 1), i -> _c[i] >= {2 * words - 1}), i -> struct(i as _i, 1 as _n, xxhash64(_h[i], 1) as _run))"
    two = f"transform(filter(sequence(0, size(_h) - 1), i -> i < size(_h) - 1 and _c[i] + get(_c, i + 1) >= {2 * words - 2}), i -> struct(i as _i, 2 as _n, xxhash64(_h[i], get(_h, i + 1), 2) as _run))"
    return lines.select("_d", F.explode(F.expr(f"concat({one}, {two})")).alias("_x")).select("_d", "_x._i", "_x._n", "_x._run")


def _prints(df: DataFrame) -> DataFrame:
    """_d, _at, _print and the hashes of the line before, the gram's two lines and the line after (null beyond the ends):
    the fingerprints that some window selects, each position once however many windows select it."""
    lines = df.select("_d", F.expr(_numbered_hashes("_t")).alias("_h")).where(f"_d is not null and size(_h) >= {T_LINES}")
    grams = lines.withColumn("_g", F.expr("transform(sequence(0, size(_h) - 2), i -> xxhash64(_h[i], _h[i + 1]))"))
    chosen = F.expr("array_distinct(transform(sequence(0, size(_h) - 3), i -> i + int(_g[i + 1] <= _g[i])))")
    spots = grams.select("_d", "_h", "_g", F.explode(chosen).alias("_at"))
    return spots.selectExpr("_d", "_at", "_g[_at] as _print", "get(_h, _at - 1) as _l", "_h[_at] as _a", "_h[_at + 1] as _b", "get(_h, _at + 2) as _r")


def line_dedup(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int | None = None) -> DataFrame:
    """Delete each counted line that belongs to a run of three lines that also stands earlier in the corpus; with
    `words`, also each that belongs to such a run of one or two lines with so many words or more in all.

    Returns df's columns with text_col replaced by the lines that stay (blank ones included), and n_lines (counted
    lines before) and n_removed.  A null text stays null, with no lines; an empty one stays empty; an empty table gives
    an empty result.  A text of any length is one row's arrays of line hashes.  Rows are told apart by id_col: of rows
    with equal ids each is matched against all other places, those of its twin included only once, and both lose the
    lines that either loses; rows with a null id neither lose lines nor count as earlier places.  Other columns may have
    any names but n_lines and n_removed, which are an error: they travel aside."""
    if clash := {"n_lines", "n_removed"} & set(df.columns):
        raise ValueError(f"columns named {sorted(clash)} are there already")
    rows = df.select(F.col(f"`{id_col}`").alias("_d"), F.col(f"`{text_col}`").alias("_t"), F.struct(*(F.col(f"`{x}`") for x in df.columns)).alias("_row"))
    prints = _prints(rows)
    # fingerprints that were selected at two positions or more
    again = prints.select("_print", F.xxhash64("_d", "_at").alias("_p")).groupBy("_print").agg(F.min("_p").alias("_lo"), F.max("_p").alias("_hi")).where("_lo <> _hi").select("_print")
    # their matches are extended by a line to either side: the runs of three lines that hold the gram
    met = prints.join(again, "_print")
    wide = "filter(array(if(_l is null, null, struct(_at - 1 as _i, xxhash64(_l, _a, _b) as _run)), if(_r is null, null, struct(_at as _i, xxhash64(_a, _b, _r) as _run))), x -> x is not null)"
    some = met.select("_d", F.explode(F.expr(wide)).alias("_x")).select("_d", "_x._i", F.lit(T_LINES).alias("_n"), "_x._run")
    if words is not None:
        some = some.union(_short_runs(rows, words))
    first = some.groupBy("_run").agg(F.min(F.struct("_d", "_i")).alias("_first"), F.max(F.struct("_d", "_i")).alias("_last")).where("_first <> _last").select("_run", "_first")
    marked = some.join(first, "_run").where("struct(_d, _i) > _first").groupBy("_d").agg(F.collect_set(F.struct("_i", "_n")).alias("_starts"))
    split = "split(_t, '\\n', -1)"
    counted = f"filter(transform({split}, (x, i) -> if(trim(x) <> '', i, -1)), i -> i >= 0)"
    out = rows.join(marked, "_d", "left").withColumn("_counted", F.expr(counted))
    # copies of a run have the same words, so the count may come last
    enough = f"s._n = {T_LINES} or aggregate(slice(_counted, s._i + 1, s._n), 0, (n, i) -> n + size(filter(split(_lines[i], '\\\\s+'), w -> w <> ''))) >= {words or 0}"
    starts = "_starts" if words is None else f"nullif(filter(_starts, s -> {enough}), cast(array() as array<struct<_i:int,_n:int>>))"
    out = out.withColumn("_lines", F.expr(split)).withColumn("_starts", F.expr(starts))
    gone = "array_distinct(flatten(transform(_starts, s -> slice(_counted, s._i + 1, s._n))))"
    out = out.withColumn("_gone", F.expr(gone))
    kept = "array_join(transform(array_except(sequence(0, size(_lines) - 1), _gone), i -> _lines[i]), '\\n')"
    own = {x: F.col("_row").getField(x) for x in df.columns}
    return out.select(
        *(F.when(F.col("_gone").isNull(), v).otherwise(F.expr(kept)).alias(x) if x == text_col else v.alias(x) for x, v in own.items()),
        F.expr("if(_counted is null, 0L, cast(size(_counted) as long))").alias("n_lines"),
        F.expr("if(_gone is null, 0L, cast(size(_gone) as long))").alias("n_removed"),
    )


ORACLE = """
with l as (select doc_id, list_filter(string_split(text, chr(10)), lambda x: trim(x) <> '') as h, string_split(text, chr(10)) as ls from documents),
w as (select doc_id, i, [h[i], h[i + 1], h[i + 2]] as run from (select doc_id, h, unnest(range(1, len(h) - 1)) as i from l)),
f as (select doc_id, i, row_number() over (partition by run order by doc_id, i) > 1 as later from w),
g as (select doc_id, list(distinct k) as gone from (select doc_id, unnest([i, i + 1, i + 2]) as k from f where later) group by doc_id),
x as (select doc_id, ls, h, gone, list_filter(range(1, len(ls) + 1), lambda i: trim(ls[i]) <> '') as counted from l left join g using (doc_id)),
y as (select doc_id, ls, len(h) as n, len(coalesce(gone, [])) as r, list_transform(coalesce(gone, []), lambda k: counted[k]) as bad from x)
select doc_id, coalesce(n, 0)::bigint as n_lines, r::bigint as n_removed,
  sha256(coalesce(array_to_string(list_transform(list_filter(range(1, len(ls) + 1), lambda i: not list_contains(bad, i)), lambda i: ls[i]), chr(10)), '')) as kept_sha256
from y
"""
