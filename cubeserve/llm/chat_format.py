"""Chat formatting with Spark expressions only, reversible and with a loss mask.

A conversation's turns are collected as structs and sorted by turn; neighbours of one role are merged into a run
by array functions; the runs are concatenated. Inside roles and texts a backslash is doubled and every control
string gets a backslash after its first character, so no text can end a turn, and unescaping gives the text back.

Defined cases: null role, null text: empty; null turn sorts first; equal turns go by role, then text; rows with a
null conv_id form one conversation; repeated rows are repeated turns; an empty table gives an empty result; other
columns are ignored. A conversation is one output row, so its turns meet in one task by definition.
"""

from pyspark.sql import Column, DataFrame, functions as F

from .common import pick, running

#: This template's marks, and strings that other chat templates use as controls.
TURN, TEXT, PART, END = "<|turn|>", "<|text|>", "<|part|>", "<|end|>"
CONTROLS = ("<|", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")


def escape(x: Column) -> Column:
    x = F.replace(x, F.lit("\\"), F.lit("\\\\"))
    for c in CONTROLS:
        x = F.replace(x, F.lit(c), F.lit(c[0] + "\\" + c[1:]))
    return x


def unescape(x: Column) -> Column:
    return F.regexp_replace(x, r"(?s)\\(.)", "$1")


def format_conversations(rows: DataFrame, loss_role: str = "assistant", conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """conv_id, formatted, loss_mask: array of code-point ranges (start, end) of the loss role's texts in `formatted`."""
    rows = pick(rows, conv_id=conv_id, turn=turn, role=role, text=text).select("conv_id", F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")).alias("t"))
    grouped = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    # where a run of one role starts; the next start (or the end) closes it
    at = F.filter(F.sequence(F.lit(1), F.size("turns")), lambda i: (i == 1) | (F.element_at("turns", i)["role"] != F.element_at("turns", F.greatest(i - 1, F.lit(1)))["role"]))
    starts = grouped.withColumn("starts", at)
    runs = starts.withColumn(
        "runs",
        F.transform("starts", lambda s, k: F.struct(
            F.element_at("turns", s)["role"].alias("role"),
            F.transform(F.slice("turns", s, F.coalesce(F.get("starts", k + 1), F.size("turns") + 1) - s), lambda t: escape(t["text"])).alias("parts"),
        )),
    )
    # pieces of the output: (string, whether the loss counts it)
    piece = lambda x, loss: F.struct(x.alias("s"), loss.alias("loss"))
    no = F.lit(False)
    pieces = F.flatten(F.transform("runs", lambda r: F.flatten(F.array(
        F.array(piece(F.concat(F.lit(TURN), escape(r["role"]), F.lit(TEXT)), no)),
        F.flatten(F.transform(r["parts"], lambda p, k: F.array(piece(F.when(k > 0, PART).otherwise(""), no), piece(p, r["role"] == loss_role)))),
        F.array(piece(F.lit(END), no)),
    ))))
    out = runs.select("conv_id", pieces.alias("pieces"))
    none = F.expr("cast(array() as array<struct<start:int,end:int>>)")

    def covered(at, p):
        end = at + F.length(p["s"])
        return end, F.when(p["loss"], F.array(F.struct(at.alias("start"), end.alias("end")))).otherwise(none)

    mask = running(F.col("pieces"), F.lit(0), covered, none)
    return out.select("conv_id", F.array_join(F.transform("pieces", lambda p: p["s"]), "").alias("formatted"), mask.alias("loss_mask"))


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, turns: array of (role, text), loss_text: what the mask covers; all unescaped from `formatted`."""
    segments = F.slice(F.split("formatted", r"<\|turn\|>"), 2, F.greatest(F.size(F.split("formatted", r"<\|turn\|>")) - 1, F.lit(0)))

    def turns(seg):
        sides = F.split(seg, r"<\|text\|>", 2)
        body = F.substring(sides[1], F.lit(1), F.length(sides[1]) - len(END))
        return F.transform(F.split(body, r"<\|part\|>"), lambda p: F.struct(unescape(sides[0]).alias("role"), unescape(p).alias("text")))

    loss = F.array_join(F.transform("loss_mask", lambda m: unescape(F.substring("formatted", m["start"] + 1, m["end"] - m["start"]))), "")
    return formatted.select("conv_id", "formatted", F.flatten(F.transform(segments, turns)).alias("turns"), loss.alias("loss_text"))
