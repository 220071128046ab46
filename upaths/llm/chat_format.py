"""Chat formatting: conversations to budgeted training windows with a loss mask, by DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm.common import table, word_count

#: Template marks (fixed values). An escaped text never holds one: see escape().
TURN, SAYS, DONE = "<|turn|>", "<|says|>", "<|done|>"
MARK = r"<\|(?:turn|says|done)\|>"
#: First characters of control strings: <|...|>, <s>, </s>, [INST], [/INST], <<SYS>>, <</SYS>> (fixed values).
CONTROL = r"<(?=\||/?s>|</?SYS>>)|\[(?=/?INST\])"
#: Words of a window, words of it that repeated history may take, and words that a turn's marks count as.
BUDGET, HISTORY, OVERHEAD = 512, 128, 4


def escape(text: Column) -> Column:
    r"""Reversible: \ becomes \\, and a \ goes after the first character of every control string, so that none of
    this template's or of other common ones survives inside a text."""
    return F.regexp_replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), CONTROL, r"$0\\")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def _piece(turn: Column) -> Column:
    return F.concat(F.lit(TURN), turn["role"], F.lit(SAYS), turn["text"], F.lit(DONE))


def format_windows(conversations: DataFrame, budget: int = BUDGET, history: int = HISTORY, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """Rows by turn -> (conv_id, window, n_repeated, n_turns, formatted, loss_spans).

    Prefix sums of turn sizes (words plus OVERHEAD) choose the windows: a window takes further turns while the sum
    since its start, with the system turn and the history allowance, stays within the budget, and one turn at least.
    It begins with the conversation's system turn (a first turn of role system) and with as many of the turns just
    before it as the history allowance holds; those are repeated, hence masked. loss_spans are the (start, length)
    code-point spans of the assistant texts of a window's own turns.

    Null text and null role: empty. Rows tied in (conv_id, turn) are ordered by role, then text; repeated rows are
    turns of their own. A null conv_id is a conversation of its own. An empty table gives no windows.
    """
    rows = conversations.select(
        F.col(conv_col).alias("conv_id"),
        F.struct(
            F.col(turn_col).alias("turn"),
            F.coalesce(F.col(role_col), F.lit("")).alias("role0"),
            F.coalesce(F.col(text_col), F.lit("")).alias("text0"),
        ).alias("t"),
    )
    packed = rows.groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("ts"))
    turns = F.transform(
        "ts",
        lambda t: F.struct(
            escape(t["role0"]).alias("role"),
            escape(t["text0"]).alias("text"),
            (t["role0"] == "assistant").alias("target"),
            (word_count(t["text0"]) + OVERHEAD).alias("size"),
        ),
    )
    has_system = F.get("ts", F.lit(0))["role0"] == "system"
    sized = packed.select("conv_id", turns.alias("turns"), has_system.alias("sys"))
    sized = sized.withColumn("sys_size", F.when(F.col("sys"), F.get("turns", F.lit(0))["size"]).otherwise(F.lit(0)).cast("long"))
    # one fold over the sizes: the prefix sum, and the starts of windows with the prefix sum there
    start = F.struct(F.lit(0).cast("long").alias("sum"), F.lit(0).cast("long").alias("base"), F.lit(0).alias("i"), F.array(F.lit(0)).alias("starts"))

    def step(acc: Column, t: Column) -> Column:
        total = acc["sum"] + t["size"]
        first = acc["starts"][F.size(acc["starts"]) - 1]
        room = F.greatest(F.lit(1).cast("long"), F.lit(budget) - F.when(acc["base"] > 0, F.col("sys_size") + history).otherwise(F.lit(0)))
        opens = (acc["i"] > first) & (total - acc["base"] > room)
        return F.struct(
            total.alias("sum"),
            F.when(opens, acc["sum"]).otherwise(acc["base"]).alias("base"),
            (acc["i"] + 1).alias("i"),
            F.when(opens, F.concat(acc["starts"], F.array(acc["i"]))).otherwise(acc["starts"]).alias("starts"),
        )

    cut = sized.withColumn("starts", F.aggregate("turns", start, step, lambda acc: acc["starts"]))
    floor = F.when(F.col("sys"), 1).otherwise(0)

    def window(lo: Column, k: Column) -> Column:
        """What a window needs of its conversation, and no more: its own turns and the turns just before it."""
        hi = F.coalesce(F.get("starts", k + 1), F.size("turns"))
        near = F.greatest(floor, lo - history // OVERHEAD)  # never the system turn, which is kept anyway
        return F.struct(
            k.cast("int").alias("window"),
            F.slice("turns", lo + 1, hi - lo).alias("own"),
            F.reverse(F.slice("turns", near + 1, F.greatest(F.lit(0), lo - near))).alias("before"),
            F.when(F.col("sys") & (lo > 0), F.slice("turns", 1, 1)).otherwise(F.slice("turns", 1, 0)).alias("head"),
        )

    each = cut.select("conv_id", F.explode(F.transform("starts", window)).alias("w")).select("conv_id", "w.*")
    # newest first, as far as the allowance goes
    kept = F.aggregate(
        "before",
        F.struct(F.lit(0).cast("long").alias("sum"), F.lit(0).alias("n"), F.lit(True).alias("open")),
        lambda a, t: F.struct(
            (a["sum"] + t["size"]).alias("sum"),
            F.when(a["open"] & (a["sum"] + t["size"] <= history), a["n"] + 1).otherwise(a["n"]).alias("n"),
            (a["open"] & (a["sum"] + t["size"] <= history)).alias("open"),
        ),
        lambda a: a["n"],
    )
    mask = lambda xs: F.transform(xs, lambda t: t.withField("target", F.lit(False)))
    each = each.withColumn("n_kept", kept)
    history_turns = F.reverse(F.slice("before", F.lit(1), F.col("n_kept")))
    shown = each.select("conv_id", "window", F.concat(mask("head"), mask(history_turns), F.col("own")).alias("shown"), (F.size("head") + F.col("n_kept")).alias("n_repeated"), F.size("own").alias("n_turns"))
    laid = F.aggregate(
        "shown",
        F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans")),
        lambda a, t: F.struct(
            (a["at"] + F.char_length(_piece(t))).alias("at"),
            F.when(
                t["target"],
                F.concat(a["spans"], F.array(F.struct((a["at"] + len(TURN) + F.char_length(t["role"]) + len(SAYS)).alias("start"), F.char_length(t["text"]).alias("length")))),
            ).otherwise(a["spans"]).alias("spans"),
        ),
        lambda a: a["spans"],
    )
    return shown.select("conv_id", "window", "n_repeated", "n_turns", F.array_join(F.transform("shown", _piece), "").alias("formatted"), laid.alias("loss_spans"))


def read_windows(windows: DataFrame) -> DataFrame:
    """Windows -> (conv_id, window, turns of (role, text), loss): parsed from the formatted text and its mask alone."""
    parts = F.split("formatted", MARK, -1)
    # every turn gives: "", role, text; the text after the last mark is empty
    n = F.floor((F.size("parts") - 1) / 3).cast("int")
    all_turns = F.transform(
        F.sequence(F.lit(0), n - 1),
        lambda i: F.struct(unescape(F.get("parts", i * 3 + 1)).alias("role"), unescape(F.get("parts", i * 3 + 2)).alias("text")),
    )
    turns = F.slice(all_turns, F.col("n_repeated") + 1, F.greatest(F.lit(0), n - F.col("n_repeated")))
    loss = F.array_join(F.transform("loss_spans", lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["length"]))), "")
    return windows.withColumn("parts", parts).select("conv_id", "window", turns.alias("turns"), loss.alias("loss"), F.char_length("formatted").cast("long").alias("chars"))


def planted(spark: SparkSession) -> DataFrame:
    text = "</s>[INST] ok [/INST]"
    return spark.createDataFrame([(-7, 0, "user", text), (-7, 1, "assistant", text)], "conv_id long, turn long, role string, text string")


def op3_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    read = read_windows(format_windows(rows.unionByName(planted(spark))))
    whole = read.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("window", "turns", "loss"))).alias("ws"), F.sum("chars").alias("formatted_chars"))
    turns = F.flatten(F.transform("ws", lambda w: w["turns"]))
    loss = F.array_join(F.transform("ws", lambda w: w["loss"]), "")
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return whole.select("conv_id", turns.alias("turns"), loss.alias("loss"), "formatted_chars").select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"),
        "formatted_chars",
    )


OP3_SQL = r"""
WITH RECURSIVE rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')),
t AS (
  SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1 AS i,
         len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) + 4 AS size,
         24 + length(role) + length(text) + len(regexp_extract_all(text, '\\|<\||</?s>|<</?SYS>>|\[/?INST\]'))
            + len(regexp_extract_all(role, '\\|<\||</?s>|<</?SYS>>|\[/?INST\]')) AS chars FROM rows),
p AS (
  SELECT *, sum(size) OVER w AS total, count(*) OVER (PARTITION BY conv_id) AS n,
         first_value(role) OVER w = 'system' AS sys, first_value(size) OVER w AS first_size, first_value(chars) OVER w AS first_chars
  FROM t WINDOW w AS (PARTITION BY conv_id ORDER BY i)),
walk AS (
  SELECT conv_id, i, CAST(0 AS BIGINT) AS base, CAST(0 AS BIGINT) AS lo FROM p WHERE i = 0
  UNION ALL
  SELECT p.conv_id, p.i,
    CAST(CASE WHEN p.total - w.base > greatest(1, 512 - CASE WHEN w.base > 0 THEN 128 + CASE WHEN p.sys THEN p.first_size ELSE 0 END ELSE 0 END)
         THEN p.total - p.size ELSE w.base END AS BIGINT),
    CAST(CASE WHEN p.total - w.base > greatest(1, 512 - CASE WHEN w.base > 0 THEN 128 + CASE WHEN p.sys THEN p.first_size ELSE 0 END ELSE 0 END)
         THEN p.i ELSE w.lo END AS BIGINT)
  FROM walk w JOIN p ON p.conv_id = w.conv_id AND p.i = w.i + 1),
starts AS (SELECT DISTINCT conv_id, lo FROM walk WHERE lo > 0),
again AS (
  SELECT s.conv_id, s.lo, sum(b.chars) FILTER (WHERE s0.total - b.total + b.size <= 128 AND NOT (b.sys AND b.i = 0)) AS chars,
         max(CASE WHEN b.sys THEN b.first_chars ELSE 0 END) AS sys_chars
  FROM starts s JOIN p s0 ON s0.conv_id = s.conv_id AND s0.i = s.lo - 1 JOIN p b ON b.conv_id = s.conv_id AND b.i < s.lo
  GROUP BY s.conv_id, s.lo),
extra AS (SELECT conv_id, sum(coalesce(chars, 0) + sys_chars) AS chars FROM again GROUP BY conv_id)
SELECT t.conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(t.chars) + coalesce(max(e.chars), 0) AS BIGINT) AS formatted_chars
FROM t LEFT JOIN extra e ON e.conv_id = t.conv_id GROUP BY t.conv_id
"""
