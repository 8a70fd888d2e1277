"""Chat formatting with native expressions only.

A declarative template gives each role its marks and whether its text counts for the loss; a
finite-state machine over roles checks the order of turns. Control strings inside texts are broken up
by an escape character, so marks are unambiguous and the output can be read back.

Cases: turns sort by (turn, role, text), nulls first, so ties have one order; null texts and null roles
count as empty; repeated rows are turns of their own; unknown roles get generic marks and an invalid
state; an empty table gives no conversation; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Marks before and after a turn's text, and whether the text is under the loss mask.
TEMPLATE = {
    "system": ("<<SYS>>", "<</SYS>>", False),
    "user": ("[INST] ", " [/INST]", False),
    "assistant": (" ", "</s>", True),
}
#: Any other role stands between these three.
OTHER = ("[ROLE]", "[TEXT]", "[/ROLE]")
CONTROLS = ("<<SYS>>", "<</SYS>>", "[INST]", "[/INST]", "</s>", *OTHER)
ESCAPE = "\\"
#: State after each role: start -> system or user, then user and assistant by turns.
MACHINE = {("start", "system"): "system", ("start", "user"): "user", ("system", "user"): "user", ("user", "assistant"): "assistant", ("assistant", "user"): "user"}
ACCEPTING = ("assistant", "user")


def escape(text: Column) -> Column:
    broken = [(ESCAPE, ESCAPE * 2), *((c, c[0] + ESCAPE + c[1:]) for c in CONTROLS)]
    return reduce(lambda t, pair: F.replace(t, F.lit(pair[0]), F.lit(pair[1])), broken, text)


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"\\(\\?)", "$1")


def conversations(rows: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row per conversation with its turns in order."""
    empty = F.lit("")
    one = F.struct(F.col(turn).alias("turn"), F.coalesce(F.col(role), empty).alias("role"), F.coalesce(F.col(text), empty).alias("text"))
    return rows.groupBy(F.col(conv).alias("conv_id")).agg(F.sort_array(F.collect_list(one)).alias("turns"))


def role_case(role: Column, value, other: Column) -> Column:
    return reduce(lambda c, name: c.when(role == name, value(name)), list(TEMPLATE)[1:], F.when(role == list(TEMPLATE)[0], value(list(TEMPLATE)[0]))).otherwise(other)


def format_turns(convs: DataFrame) -> DataFrame:
    """Adds segments (text, loss), the formatted string, the machine's last state and validity."""

    def parts(t: Column) -> Column:
        role = t["role"]
        begin = role_case(role, lambda r: F.lit(TEMPLATE[r][0]), F.concat(F.lit(OTHER[0]), escape(role), F.lit(OTHER[1])))
        end = role_case(role, lambda r: F.lit(TEMPLATE[r][1]), F.lit(OTHER[2]))
        loss = role_case(role, lambda r: F.lit(TEMPLATE[r][2]), F.lit(False))
        mark = lambda x: F.struct(x.alias("text"), F.lit(False).alias("loss"))
        return F.array(mark(begin), F.struct(escape(t["text"]).alias("text"), loss.alias("loss")), mark(end))

    machine = F.create_map(*[F.lit(x) for (state, role), then in MACHINE.items() for x in (f"{state}>{role}", then)])
    step = lambda state, t: F.coalesce(F.element_at(machine, F.concat(state, F.lit(">"), t["role"])), F.lit("rejected"))
    out = convs.withColumn("segments", F.flatten(F.transform("turns", parts)))
    out = out.withColumn("state", F.aggregate("turns", F.lit("start"), step))
    return out.withColumn("formatted", F.array_join(F.transform("segments", lambda s: s["text"]), "")).withColumn("valid", F.col("state").isin(*ACCEPTING))


def read_turns(formatted: Column) -> Column:
    """Roles and texts recovered from a formatted string."""
    turn = r"(?s)<<SYS>>.*?<</SYS>>|\[INST\] .*?\[/INST\]|\[ROLE\].*?\[/ROLE\]| .*?</s>"

    def one(raw: Column) -> Column:
        def is_role(name: str) -> Column:
            begin, end, _ = TEMPLATE[name]
            inner = F.substring(raw, F.lit(len(begin) + 1), F.length(raw) - len(begin) - len(end))
            return F.struct(F.lit(name).alias("role"), unescape(inner).alias("text"))

        split = F.instr(raw, OTHER[1])
        named = F.struct(
            unescape(F.substring(raw, F.lit(len(OTHER[0]) + 1), split - 1 - len(OTHER[0]))).alias("role"),
            unescape(F.substring(raw, split + len(OTHER[1]), F.length(raw) - split + 1 - len(OTHER[1]) - len(OTHER[2]))).alias("text"),
        )
        return F.when(raw.startswith("<<SYS>>"), is_role("system")).when(raw.startswith("[INST]"), is_role("user")).when(raw.startswith("[ROLE]"), named).otherwise(is_role("assistant"))

    return F.transform(F.regexp_extract_all(formatted, F.lit(turn), F.lit(0)), one)


def digests(formatted: DataFrame) -> DataFrame:
    """What can be read back from the formatted strings and from the segments' loss flags."""
    back = formatted.withColumn("back", read_turns(F.col("formatted")))
    learned = F.array_join(F.transform(F.filter("segments", lambda s: s["loss"]), lambda s: unescape(s["text"])), "")
    back = back.withColumn("learned", learned)
    said = F.array_join(F.transform("back", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("back").cast("long").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.length("learned").cast("long").alias("loss_chars"),
        F.sha2(F.col("learned"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
        "valid",
    )


def probe(rows: DataFrame) -> DataFrame:
    """The rows and conversation -1, whose two texts are made of control strings."""
    said = "</s>[INST] ok [/INST]"
    role = F.when(F.col("id") == 0, "user").otherwise("assistant")
    extra = rows.sparkSession.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), role.alias("role"), F.lit(said).alias("text"))
    return rows.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text").unionByName(extra)


def _sql_escape(text: str) -> str:
    out = f"replace({text}, '{ESCAPE}', '{ESCAPE * 2}')"
    for c in CONTROLS:
        out = f"replace({out}, '{c}', '{c[0] + ESCAPE + c[1:]}')"
    return out


_MARKS = " ".join(f"WHEN '{role}' THEN {len(begin) + len(end)}" for role, (begin, end, _) in TEMPLATE.items())
ORACLE = f"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), ordered AS (
  SELECT *, lag(role, 1, 'start') OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) AS past,
    row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) AS place
  FROM t
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY place)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY place) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(length({_sql_escape("text")}) + CASE role {_MARKS} ELSE {sum(map(len, OTHER))} + length({_sql_escape("role")}) END)::BIGINT AS formatted_chars,
  bool_and(past || '>' || role IN ({", ".join(f"'{a}>{b}'" for a, b in MACHINE)})) AND max_by(role, place) IN {ACCEPTING} AS valid
FROM ordered GROUP BY conv_id
"""
