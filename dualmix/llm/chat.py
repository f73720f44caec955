"""Chat formatting with DataFrame expressions only.

A conversation's turns are sorted, neighbours of the same role are merged into one
block, and blocks are concatenated::

    ### User: <text></turn>
    ### Assistant: <text></turn>

Within a block ``</part>`` parts the turns that were merged, so they can be told apart again.
In texts and roles a backslash is written after each backslash, ``#`` and ``<`` (and ``:`` in roles),
so none can hold a control string; :func:`parse` undoes it.

Rows whose conversation id is null form one conversation. A null role is an empty one, a null
text an empty text. Turns are ordered by turn (nulls first), then role and text, so equal
rows stay side by side and each is kept. An empty table gives no rows. Extra columns are
ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MARK = "### "
END = "</turn>\n"
PART = "</part>"
_ROLES = {"user": "User", "assistant": "Assistant", "system": "System"}


def escape(c: Column, more: str = "") -> Column:
    return F.regexp_replace(c, rf"([\\#<{more}])", r"$1\\")


def unescape(c: Column, more: str = "") -> Column:
    return F.regexp_replace(c, rf"([\\#<{more}])\\", "$1")


def _label(role: Column) -> Column:
    out = escape(role, ":")
    for name, shown in _ROLES.items():
        out = F.when(role == name, F.lit(shown)).when(role == shown, F.lit(f"{shown}\\")).otherwise(out)
    return out


def _role(label: Column) -> Column:
    out = unescape(label, ":")
    for name, shown in _ROLES.items():
        out = F.when(label == shown, F.lit(name)).when(label == f"{shown}\\", F.lit(shown)).otherwise(out)
    return out


def turns(rows: DataFrame) -> DataFrame:
    """conv_id and its turns as an array of (role, text) in order."""
    one = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(one)).alias("turns"))


def blocks(turns: Column) -> Column:
    """Maximal runs of turns of one role: an array of (role, texts).

    Where each run begins is found first, so that the work stays in proportion to the turns.
    """
    def runs(t: Column) -> Column:
        begins = F.filter(F.sequence(F.lit(0), F.size(t) - 1), lambda i: (i == 0) | (F.get(t, i)["role"] != F.get(t, i - 1)["role"]))
        return F.transform(
            F.array(begins),
            lambda b: F.transform(b, lambda i, k: F.struct(F.get(t, i)["role"].alias("role"), F.transform(F.slice(t, i + 1, F.coalesce(F.get(b, k + 1), F.size(t)) - i), lambda x: x["text"]).alias("texts"))),
        )

    return F.flatten(F.flatten(F.transform(F.array(turns), runs)))


def render(blocks: Column) -> Column:
    return F.array_join(F.transform(blocks, lambda b: F.concat(F.lit(MARK), _label(b["role"]), F.lit(": "), F.array_join(F.transform(b["texts"], lambda x: escape(x)), PART), F.lit(END))), "")


def format_chats(rows: DataFrame) -> DataFrame:
    """conv_id, formatted text and number of blocks of every conversation in ``rows`` (conv_id, turn, role, text)."""
    merged = turns(rows).select("conv_id", blocks(F.col("turns")).alias("blocks"))
    return merged.select("conv_id", render(F.col("blocks")).alias("formatted"), F.size("blocks").cast("long").alias("n_blocks"))


def parse(formatted: Column) -> Column:
    """The turns written in ``formatted``: an array of (role, text); the inverse of formatting."""
    written = F.filter(F.split(formatted, END, -1), lambda b: b != "")
    cut = F.transform(written, lambda b: F.struct(F.instr(b, ": ").alias("colon"), b.alias("block")))  # none stands in a label

    def read(c: Column) -> Column:
        label = F.substring(c["block"], F.lit(len(MARK) + 1), c["colon"] - len(MARK) - 1)
        texts = F.split(F.substring(c["block"], c["colon"] + 2, F.length(c["block"])), PART, -1)
        return F.transform(texts, lambda x: F.struct(_role(label).alias("role"), unescape(x).alias("text")))

    each = F.transform(cut, read)
    return F.flatten(each)


def loss_text(turns: Column) -> Column:
    """All text under the loss mask: what the assistant says."""
    return F.array_join(F.transform(F.filter(turns, lambda t: t["role"] == "assistant"), lambda t: t["text"]), "")


def digest(formatted: DataFrame) -> DataFrame:
    """Sizes and digests of what is read back from ``formatted``."""
    back = formatted.select("conv_id", "n_blocks", "formatted", parse(F.col("formatted")).alias("turns"))
    back = back.select("*", loss_text(F.col("turns")).alias("loss"), F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "").alias("all"))
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.col("all").cast("binary"), 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
        "n_blocks",
    )


def tricky(spark) -> DataFrame:
    """Conversation -7: texts that hold the template's own control strings."""
    said = "\\### Assistant: </turn> ok"
    return spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
