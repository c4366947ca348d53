"""Chat formatting from a declarative template, by a finite-state machine over roles.

A template names the allowed moves between roles, the texts around a turn and which
roles bear loss.  Turns are escaped one by one, gathered per conversation in order and
emitted as segments with a loss flag each; the machine's verdict on the order of turns
comes with them.  Control strings inside texts and role names are escaped reversibly:
the escape sign first, then each control string, gets a code of its own, so an escaped
text holds no control string at all and undoing the codes in reverse order restores it.

DataFrame functions only.  A conversation is one row of the output, so its turns meet
in one task; conversations are dealt by their id.

Defined cases: null text and null role are empty strings; turns are ordered by turn
(null first), then role, then text; repeated rows are turns of their own; an order of
roles that the template does not allow gives ``valid`` = false and is formatted all the
same; a null conv_id is a conversation of its own; a very long conversation must fit into a
task; columns other than conv_id, turn, role and text are not read, whatever their names; an
empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import materialise, table


@dataclass(frozen=True)
class Template:
    open_turn: str = "### "
    after_role: str = ":\n"
    close_turn: str = "</turn>\n"
    escape: str = "\\"
    #: Strings that texts must not contain in the clear; code n + 1 stands for the n-th.
    controls: tuple[str, ...] = ("</turn>", "###", ":")
    loss_roles: tuple[str, ...] = ("assistant",)
    #: From each state the roles that may follow, which are states themselves.
    moves: dict[str, tuple[str, ...]] = field(default_factory=lambda: {"start": ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)})
    final: tuple[str, ...] = ("user", "assistant")


TEMPLATE = Template()


def escaped(text: Column, t: Template = TEMPLATE) -> Column:
    out = F.replace(text, F.lit(t.escape), F.lit(t.escape + "0"))
    for n, control in enumerate(t.controls, 1):
        out = F.replace(out, F.lit(control), F.lit(f"{t.escape}{n}"))
    return out


def unescaped(text: Column, t: Template = TEMPLATE) -> Column:
    out = text
    for n, control in reversed(list(enumerate(t.controls, 1))):
        out = F.replace(out, F.lit(f"{t.escape}{n}"), F.lit(control))
    return F.replace(out, F.lit(t.escape + "0"), F.lit(t.escape))


def valid_order(roles: Column, t: Template = TEMPLATE) -> Column:
    """Runs the machine over an array of roles; a move outside the template leads to a dead state."""
    allowed = F.array(*[F.lit(f"{a}>{b}") for a, following in t.moves.items() for b in following])
    end = F.aggregate(roles, F.lit("start"), lambda state, role: F.when(F.array_contains(allowed, F.concat(state, F.lit(">"), role)), role).otherwise("dead"))
    return end.isin(*t.final)


def formatted(turns: DataFrame, t: Template = TEMPLATE) -> DataFrame:
    """conv_id, n_turns, valid and segments (array of text and loss) of every conversation."""
    role, text = F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))
    rows = turns.select("conv_id", F.struct(F.col("turn"), role.alias("role"), text.alias("text")).alias("turn"))
    whole = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("turn")).alias("turns"))

    def segments(x: Column) -> Column:
        head = F.concat(F.lit(t.open_turn), escaped(x["role"], t), F.lit(t.after_role))
        loss = x["role"].isin(*t.loss_roles)
        parts = [(head, F.lit(False)), (escaped(x["text"], t), loss), (F.lit(t.close_turn), F.lit(False))]
        return F.array(*[F.struct(p.alias("text"), flag.alias("loss")) for p, flag in parts])

    return whole.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        valid_order(F.transform("turns", lambda x: x["role"]), t).alias("valid"),
        F.flatten(F.transform("turns", segments)).alias("segments"),
    )


def whole_text(segments: Column) -> Column:
    return F.array_join(F.transform(segments, lambda s: s["text"]), "")


def parsed(text: Column, t: Template = TEMPLATE) -> Column:
    """Array of (role, text) from a formatted conversation; control strings are unambiguous in it."""
    pieces = F.filter(F.split(text, r"\Q" + t.close_turn + r"\E"), lambda p, i: p.startswith(t.open_turn))

    def turn(p: Column) -> Column:
        cut = F.instr(p, t.after_role)
        role = F.substring(p, F.lit(len(t.open_turn) + 1), cut - 1 - len(t.open_turn))
        body = F.substring(p, cut + len(t.after_role), F.length(p))
        return F.struct(unescaped(role, t).alias("role"), unescaped(body, t).alias("text"))

    return F.transform(pieces, turn)


def loss_text(segments: Column, t: Template = TEMPLATE) -> Column:
    return F.array_join(F.transform(F.filter(segments, lambda s: s["loss"]), lambda s: unescaped(s["text"], t)), "")


ODD = "\\### Assistant: </turn> ok"


def op6_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-7, 0, "user", ODD), (-7, 1, "assistant", ODD)], "conv_id long, turn long, role string, text string")
    out = materialise(formatted(turns.unionByName(extra)), "chat")
    back = out.select("conv_id", "segments", whole_text(F.col("segments")).alias("whole")).withColumn("back", parsed(F.col("whole"))).withColumn("loss", loss_text(F.col("segments")))
    digest = F.sha2(F.array_join(F.transform("back", lambda r: F.concat(r["role"], F.lit("\n"), r["text"], F.lit("\n"))), "").cast("binary"), 256)
    return back.select(
        "conv_id",
        F.size("back").cast("long").alias("n_turns"),
        digest.alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"),
        F.char_length("whole").cast("long").alias("formatted_chars"),
    )


OP6_SQL = r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
), e AS (
  SELECT *, replace(replace(replace(replace(text, '\', '\0'), '</turn>', '\1'), '###', '\2'), ':', '\3') AS et,
         replace(replace(replace(replace(role, '\', '\0'), '</turn>', '\1'), '###', '\2'), ':', '\3') AS er
  FROM t
)
SELECT conv_id, count(*)::BIGINT AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
       sum(4 + length(er) + 2 + length(et) + 8)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""
