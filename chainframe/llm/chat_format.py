"""Chat formatting (native: Spark expressions only).

A conversation becomes one string.  Its turns are collected as structs and sorted; neighbours of the same role share
one block; texts are escaped so that no text can contain a control string, and everything can be read back.

Template (fixed values)::

    <|im_start|>role\\ntext<|im_sep|>text of the next turn of that role<|im_end|>\\n

Escaping doubles every backslash, then writes ``<|`` as ``<\\|``.  After the doubling every run of backslashes is even,
so the single one put in marks exactly the escaped places.  A line feed in a role is written ``<|nl|>``.

The loss mask is given as run lengths over the formatted string: ``runs`` alternates (length, trained), where only the
texts of the trained role count.

Defined results: null text or role counts as empty; rows with a null conversation id form one conversation of their own; ties of ``turn``
are ordered by role, then text; repeated rows stay; an empty table gives an empty result; other columns are ignored.
A conversation is one output row, so its turns are collected in one task; that is the size of the row itself.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.llm.common import blocks_of, let, starts

START, SEP, END, NL = "<|im_start|>", "<|im_sep|>", "<|im_end|>\n", "<|nl|>"
TRAINED = "assistant"


def escape(x: Column) -> Column:
    return F.replace(F.replace(x, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(x: Column) -> Column:
    return F.replace(F.replace(x, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def format_conversations(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row per conversation: ``conv_id``, ``formatted``, ``runs`` (array of length, trained)."""
    one = F.struct(F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col), F.lit("")).alias("role"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    grouped = turns.select(F.col(conv_col).alias("conv_id"), one.alias("t")).groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))

    def pieces(ts):
        def lead(x, i):
            before = F.get(ts, i - 1)["role"]
            opened = F.concat(F.lit(START), F.replace(escape(x["role"]), F.lit("\n"), F.lit(NL)), F.lit("\n"))
            return F.when(i == 0, opened).when(before == x["role"], F.lit(SEP)).otherwise(F.concat(F.lit(END), opened))

        return F.transform(ts, lambda x, i: F.struct(lead(x, i).alias("lead"), escape(x["text"]).alias("body"), (x["role"] == TRAINED).alias("trained")))

    def assembled(p):
        runs = F.flatten(F.transform(p, lambda x: F.array(F.struct(F.length(x["lead"]).cast("long").alias("length"), F.lit(False).alias("trained")), F.struct(F.length(x["body"]).cast("long").alias("length"), x["trained"].alias("trained")))))
        text = F.concat(F.array_join(F.transform(p, lambda x: F.concat(x["lead"], x["body"])), ""), F.lit(END))
        return F.struct(text.alias("formatted"), F.concat(runs, F.array(F.struct(F.lit(len(END)).cast("long").alias("length"), F.lit(False).alias("trained")))).alias("runs"))

    return grouped.select("conv_id", let(pieces(F.col("ts")), assembled).alias("a")).select("conv_id", "a.formatted", "a.runs")


def read_back(formatted: Column) -> Column:
    """Turns in order, as an array of (role, text), from a formatted string alone."""
    blocks = F.filter(F.split(formatted, r"<\|im_start\|>"), lambda b: b != "")

    def turns(b):
        at = F.instr(b, "\n")
        role = unescape(F.replace(F.substring(b, 1, at - 1), F.lit(NL), F.lit("\n")))
        body = F.substring(b, at + 1, F.length(b) - at - len(END))
        return F.transform(F.split(body, r"<\|im_sep\|>"), lambda t: F.struct(role.alias("role"), unescape(t).alias("text")))

    return F.flatten(F.transform(blocks, turns))


def cut_runs(formatted: Column, runs: Column) -> Column:
    """The pieces of a formatted string under its runs, as an array of (piece, trained).

    Blocks of runs are cut out first, then the runs of each block, so that a long conversation is not walked from its start for every run.
    """
    size = lambda g: F.aggregate(g, F.lit(0).cast("long"), lambda a, r: a + r["length"])

    def inside(block, g):
        return let(starts(F.transform(g, lambda r: r["length"])), lambda at: F.transform(g, lambda r, i: F.struct(F.substring(block, (F.get(at, i) + 1).cast("int"), r["length"].cast("int")).alias("piece"), r["trained"].alias("trained"))))

    def blocks(groups):
        return let(starts(F.transform(groups, size)), lambda at: F.flatten(F.transform(groups, lambda g, b: let(F.substring(formatted, (F.get(at, b) + 1).cast("int"), size(g).cast("int")), lambda block: inside(block, g)))))

    return let(blocks_of(runs), blocks)


def digests(formatted: DataFrame) -> DataFrame:
    """Counts and digests of what is read back from the formatted strings, and of what their loss mask covers (unescaped)."""
    masked = F.transform(F.filter(cut_runs(F.col("formatted"), F.col("runs")), lambda r: r["trained"]), lambda r: unescape(r["piece"]))
    back = formatted.select("conv_id", "formatted", read_back(F.col("formatted")).alias("turns"), F.array_join(masked, "").alias("masked"))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.length("masked").cast("long").alias("loss_chars"),
        F.sha2("masked", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
