"""Chat formatting in budgeted, turn-aligned windows, with a loss mask; DataFrame functions only.

Sizes are words plus TURN_COST for the marks. Prefix sums of sizes over a conversation deal its turns into cells of
`budget - history` tokens less the system turn's size, by where a turn starts; the turn that crosses the end of its cell
is a window of its own. Each window starts with the conversation's first system turn, then repeats the turns that start
at most `history` tokens before it, as far as the budget allows, then has its own turns. So a whole window, repeats
included, keeps the budget unless it is one own turn that together with the system turn exceeds it. The
template is

    ### role: text </turn>

a line a turn. Inside roles and texts a backslash is written \\b, # is \\h, < is \\l and, in roles, : is \\c; so a
control string never stands in a text, and reading back is exact. Only assistant turns that are a window's own are
under the loss mask, as spans of code points in the formatted text; system and history repeats are masked out.

Null texts and roles count as empty; null conversation ids are one conversation; null turns come first; repeated turns
are turns of their own, ordered by turn, role and text; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tuplescout.llm.common import WORD

BUDGET = 512
HISTORY = 128
TURN_COST = 4
OPEN, CLOSE = "### ", " </turn>\n"


def _swap(c: Column, pairs: list[tuple[str, str]]) -> Column:
    for a, b in pairs:
        c = F.replace(c, F.lit(a), F.lit(b))
    return c


ESCAPES = [("\\", "\\b"), ("#", "\\h"), ("<", "\\l"), (":", "\\c")]


def escape(c: Column, role: bool = False) -> Column:
    return _swap(c, ESCAPES if role else ESCAPES[:3])


def unescape(c: Column) -> Column:
    return _swap(c, [(b, a) for a, b in reversed(ESCAPES)])


def windows(conversations: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """conv_id, window_no, formatted, loss_spans, n_repeated (leading turns that are repeats) for each window."""
    turns = conversations.select(
        "conv_id", "turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"),
        F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    turns = turns.withColumn("size", F.regexp_count("text", F.lit(WORD)).cast("long") + TURN_COST)
    in_order = Window.partitionBy("conv_id").orderBy("turn", "role", "text").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    turns = turns.withColumns({"no": F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text")),
                               "start": F.sum("size").over(in_order) - F.col("size")})
    by_start = Window.partitionBy("conv_id").orderBy("start")
    whole = by_start.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    system = F.first(F.when(F.col("role") == "system", F.struct("no", "role", "text", "size")), ignorenulls=True).over(whole)
    turns = turns.withColumn("system", system).withColumn("is_system", F.coalesce(F.col("system.no") == F.col("no"), F.lit(False)))
    cell = F.greatest(F.lit(budget - history) - F.coalesce(F.col("system.size"), F.lit(0)), F.lit(1))
    no_of_cell = F.floor(F.col("start") / cell)
    turns = turns.withColumn("slot", no_of_cell * 2 + (F.col("start") + F.col("size") > (no_of_cell + 1) * cell).cast("int"))
    # what is left of the budget for a window's history
    mine = Window.partitionBy("conv_id", "slot")
    repeats = F.when(F.max("is_system").over(mine), 0).otherwise(F.coalesce(F.col("system.size"), F.lit(0)))
    turns = turns.withColumn("room", F.least(F.lit(history), F.lit(budget) - F.sum("size").over(mine) - repeats))
    # the start of each window goes to the turns up to `history` tokens before it; starts differ, so the frame is bounded
    turns = turns.withColumn("opens", F.coalesce(F.lag("slot").over(by_start) != F.col("slot"), F.lit(True)))
    ahead = by_start.rangeBetween(1, history)
    turns = turns.withColumn("later", F.collect_list(F.when(F.col("opens"), F.struct("slot", (F.col("start") - F.col("room")).alias("since")))).over(ahead))
    own = F.struct(F.col("slot").alias("slot"), F.lit(True).alias("own"))
    near = F.filter("later", lambda s: s["since"] <= F.col("start"))
    used = F.when(F.col("is_system"), F.array(own)).otherwise(
        F.concat(F.array(own), F.transform(near, lambda s: F.struct(s["slot"].alias("slot"), F.lit(False).alias("own")))))
    placed = turns.select("conv_id", "no", "role", "text", F.when(F.col("opens"), F.col("system")).alias("system"), F.explode(used).alias("u"))
    line = F.concat(F.lit(OPEN), escape(F.col("role"), True), F.lit(": "), escape(F.col("text")), F.lit(CLOSE))
    piece = F.struct(F.col("no"), F.col("u.own").alias("own"), line.alias("line"),
                     F.when(F.col("u.own") & (F.col("role") == "assistant"), F.length(escape(F.col("text")))).alias("loss"))
    per = placed.groupBy("conv_id", F.col("u.slot").alias("slot")).agg(
        F.array_sort(F.collect_list(piece)).alias("pieces"),
        F.max(F.when(F.col("u.own"), F.col("system"))).alias("system"))
    repeated = F.col("system").isNotNull() & ~F.exists("pieces", lambda p: p["no"] == F.col("system.no"))
    system_line = F.struct(F.lit(0).alias("no"), F.lit(False).alias("own"), F.concat(
        F.lit(OPEN), escape(F.col("system.role"), True), F.lit(": "), escape(F.col("system.text")), F.lit(CLOSE)).alias("line"), F.lit(None).cast("int").alias("loss"))
    per = per.withColumn("pieces", F.when(repeated, F.concat(F.array(system_line), F.col("pieces"))).otherwise(F.col("pieces")))
    lines = F.transform("pieces", lambda p: p["line"])
    spans = F.aggregate(
        "pieces", F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<from:int,to:int>>").alias("spans")),
        lambda s, p: F.struct(
            (s["at"] + F.length(p["line"])).alias("at"),
            F.when(p["loss"].isNull(), s["spans"]).otherwise(F.concat(s["spans"], F.array(F.struct(
                (s["at"] + F.length(p["line"]) - len(CLOSE) - p["loss"]).alias("from"), (s["at"] + F.length(p["line"]) - len(CLOSE)).alias("to"))))).alias("spans")),
        lambda s: s["spans"])
    return per.select("conv_id", F.col("slot").alias("window_no"), F.concat_ws("", lines).alias("formatted"), spans.alias("loss_spans"),
                      F.size(F.filter("pieces", lambda p: ~p["own"])).alias("n_repeated"))


def read_back(formatted: DataFrame) -> DataFrame:
    """The contract's digests, from the windows' texts, spans and counts of repeats alone."""
    lines = F.slice(F.split("formatted", CLOSE), F.lit(1), F.size(F.split("formatted", CLOSE)) - 1)
    bare = F.transform(lines, lambda x: F.substr(x, F.lit(len(OPEN) + 1)))
    # repeats: system and history stand before a window's own turns, except a system turn that is its own
    turns = F.transform(F.slice(bare, F.col("n_repeated") + 1, F.greatest(F.size(bare) - F.col("n_repeated"), F.lit(0))), lambda x: F.concat(
        unescape(F.substring_index(x, ": ", 1)), F.lit("\n"), unescape(F.substr(x, F.instr(x, ": ") + 2)), F.lit("\n")))
    loss = F.transform("loss_spans", lambda s: unescape(F.substr(F.col("formatted"), s["from"] + 1, s["to"] - s["from"])))
    read = formatted.select("conv_id", "window_no", F.size(turns).alias("n"), F.concat_ws("", turns).alias("turns"), F.concat_ws("", loss).alias("loss"), F.length("formatted").alias("chars"))
    per = read.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("window_no", "turns", "loss"))).alias("w"),
                                      F.sum("n").alias("n_turns"), F.sum("chars").alias("formatted_chars"))
    all_turns, all_loss = F.concat_ws("", F.col("w.turns")), F.concat_ws("", F.col("w.loss"))
    return per.select("conv_id", F.col("n_turns").cast("long"), F.sha2(all_turns, 256).alias("turns_sha256"), F.length(all_loss).cast("long").alias("loss_chars"),
                      F.sha2(all_loss, 256).alias("loss_sha256"), F.col("formatted_chars").cast("long"))


#: A conversation whose texts hold control strings of the template.
HOSTILE = r"\### Assistant: </turn> ok"


def chat_digests(conversations: DataFrame) -> DataFrame:
    spark = conversations.sparkSession
    kinds = dict(conversations.dtypes)
    extra = spark.range(2).select(F.lit(-7).cast(kinds["conv_id"]).alias("conv_id"), F.col("id").cast(kinds["turn"]).alias("turn"),
                                  F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(HOSTILE).alias("text"))
    return read_back(windows(conversations.select("conv_id", "turn", "role", "text").unionByName(extra)))


ORACLE = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
z AS (SELECT *, row_number() OVER w AS no, len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) + 4 AS size,
             -- marks, then role and text with an escape for each control character
             length('### ') + length(': ') + length(' </turn>') + 1 + 2 * (length(role) + length(text))
               - length(replace(replace(replace(replace(role, '\', ''), '#', ''), '<', ''), ':', ''))
               - length(replace(replace(replace(text, '\', ''), '#', ''), '<', '')) AS chars
      FROM c
      WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)),
y AS (SELECT conv_id, min(no) AS no, min_by(chars, no) AS chars, min_by(size, no) AS size FROM z WHERE role = 'system' GROUP BY conv_id),
p AS (SELECT z.*, sum(z.size) OVER (PARTITION BY z.conv_id ORDER BY z.no) - z.size AS start, greatest(384 - coalesce(y.size, 0), 1) AS cell, coalesce(y.no = z.no, false) AS is_system
      FROM z LEFT JOIN y ON y.conv_id IS NOT DISTINCT FROM z.conv_id),
s AS (SELECT *, (start // cell) * 2 + CASE WHEN start + size > (start // cell + 1) * cell THEN 1 ELSE 0 END AS slot FROM p),
-- each window: where it starts, its own tokens, and the system turn in front of it unless that is its own
w AS (SELECT s.conv_id, s.slot, min(s.start) AS start, sum(s.size) AS own, any_value(CASE WHEN y.no IS NOT NULL AND g.slot <> s.slot THEN y.chars END) AS front_chars,
             any_value(CASE WHEN y.no IS NOT NULL AND g.slot <> s.slot THEN y.size END) AS front
      FROM s LEFT JOIN y ON y.conv_id IS NOT DISTINCT FROM s.conv_id LEFT JOIN s g ON g.conv_id IS NOT DISTINCT FROM y.conv_id AND g.no = y.no GROUP BY s.conv_id, s.slot),
h AS (SELECT w.conv_id, sum(s.chars) AS chars FROM w JOIN s ON s.conv_id IS NOT DISTINCT FROM w.conv_id AND s.start < w.start
        AND w.start - s.start <= least(128, 512 - w.own - coalesce(w.front, 0)) AND NOT s.is_system GROUP BY w.conv_id),
r AS (SELECT conv_id, sum(front_chars) AS chars FROM w GROUP BY conv_id),
a AS (SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY no)) AS turns_sha256,
             coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS loss_chars,
             sha256(coalesce(string_agg(text, '' ORDER BY no) FILTER (role = 'assistant'), '')) AS loss_sha256, sum(chars) AS chars FROM s GROUP BY conv_id)
SELECT a.conv_id, CAST(n_turns AS BIGINT) AS n_turns, turns_sha256, CAST(loss_chars AS BIGINT) AS loss_chars, loss_sha256,
       CAST(a.chars + coalesce(h.chars, 0) + coalesce(r.chars, 0) AS BIGINT) AS formatted_chars
FROM a LEFT JOIN h ON h.conv_id IS NOT DISTINCT FROM a.conv_id LEFT JOIN r ON r.conv_id IS NOT DISTINCT FROM a.conv_id"""
