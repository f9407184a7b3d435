"""Chat formatting with Spark expressions only: sorted turns, merged roles, escaped texts, a loss mask, and reading back.

Template: ``<turn:ROLE>text`` opens a turn, ``<more:ROLE>text`` adds a further
message of the same role to it, ``</turn>`` and a line feed close it. Inside
roles and texts a backslash becomes ``\\s``, ``<`` becomes ``\\l`` and ``>``
becomes ``\\g``; so no text holds a control string and every one comes back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_CODES = (("\\", "\\s"), ("<", "\\l"), (">", "\\g"))


def escape(c: Column) -> Column:
    for plain, code in _CODES:
        c = F.replace(c, F.lit(plain), F.lit(code))
    return c


def unescape(c: Column) -> Column:
    for plain, code in reversed(_CODES):
        c = F.replace(c, F.lit(code), F.lit(plain))
    return c


def gather_turns(rows: DataFrame) -> DataFrame:
    """One row per conversation: its turns in order of (turn, role, text).

    Null texts and roles count as empty; rows that repeat stay; a null turn
    number comes first; a null conversation id is a conversation.
    """
    turn = F.struct(F.col("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(turn)).alias("turns"))


def merge_roles(turns: Column) -> Column:
    """Blocks of adjacent turns of one role: array of (role, texts)."""
    n = F.size(turns)
    ends = F.filter(
        F.sequence(F.lit(1), n),
        lambda i: (i == n) | (F.get(turns, i)["role"] != F.get(turns, i - 1)["role"]),
    )
    return F.transform(
        ends,
        lambda end, k: F.struct(
            F.get(turns, end - 1)["role"].alias("role"),
            F.transform(
                F.slice(turns, F.when(k == 0, 0).otherwise(F.get(ends, k - 1)) + 1, end - F.when(k == 0, 0).otherwise(F.get(ends, k - 1))),
                lambda t: t["text"],
            ).alias("texts"),
        ),
    )


def format_conversations(rows: DataFrame, loss_role: str = "assistant") -> DataFrame:
    """``formatted`` and its ``loss_mask`` for every conversation.

    The mask tiles the formatted text: each entry skips the characters of a
    control mark, then covers a text's characters, under the loss or not. An
    empty table gives an empty result. Columns other than conv_id, turn, role
    and text are ignored.
    """
    merged = gather_turns(rows).select("conv_id", merge_roles(F.col("turns")).alias("blocks"))
    safe = merged.select(
        "conv_id",
        F.transform(
            "blocks",
            lambda b: F.struct(b["role"].alias("role"), escape(b["role"]).alias("mark"), F.transform(b["texts"], escape).alias("texts")),
        ).alias("blocks"),
    )

    def written(b: Column) -> Column:
        return F.concat(F.lit("<turn:"), b["mark"], F.lit(">"), F.array_join(F.transform(b["texts"], lambda t, k: F.when(k == 0, t).otherwise(F.concat(F.lit("<more:"), b["mark"], F.lit(">"), t))), ""), F.lit("</turn>\n"))

    def tiles(b: Column) -> Column:
        texts = F.transform(
            b["texts"],
            lambda t: F.struct((F.length(b["mark"]) + 7).alias("skip"), F.length(t).alias("cover"), (b["role"] == F.lit(loss_role)).alias("loss")),
        )
        return F.concat(texts, F.array(F.struct(F.lit(7).alias("skip"), F.lit(1).alias("cover"), F.lit(False).alias("loss"))))

    return safe.select(
        "conv_id",
        F.array_join(F.transform("blocks", written), "").alias("formatted"),
        F.flatten(F.transform("blocks", tiles)).alias("loss_mask"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """Turns and the text under the loss mask, from ``formatted`` and ``loss_mask`` alone."""
    pieces = formatted.select("conv_id", "formatted", "loss_mask", F.split("formatted", "<").alias("pieces"))
    pieces = pieces.withColumn("pieces", F.slice("pieces", 2, F.greatest(F.size("pieces") - 1, F.lit(0))))
    tiled = F.aggregate("loss_mask", F.lit(0), lambda n, m: n + m["skip"] + m["cover"])
    fits = (tiled == F.length("formatted")) & (F.size("pieces") == F.size("loss_mask"))
    checked = pieces.withColumn("pieces", F.when(fits, F.col("pieces")).otherwise(F.raise_error(F.lit("the loss mask does not fit the text")).cast("array<string>")))
    turns = F.transform(
        F.filter("pieces", lambda p: ~p.startswith("/turn>")),
        lambda p: F.struct(
            unescape(F.substring(F.substring_index(p, ">", 1), 6, 1 << 30)).alias("role"),
            unescape(F.substring(p, F.instr(p, ">") + 1, F.length(p))).alias("text"),
        ),
    )
    loss = F.transform(
        F.filter(F.zip_with("pieces", "loss_mask", lambda p, m: F.struct(p.alias("p"), m.alias("m"))), lambda z: z["m"]["loss"]),
        lambda z: unescape(F.substring(z["p"], z["m"]["skip"], z["m"]["cover"])),
    )
    return checked.select("conv_id", "formatted", turns.alias("turns"), F.array_join(loss, "").alias("loss_text"))


def chat_digests(rows: DataFrame, loss_role: str = "assistant") -> DataFrame:
    """Digests of what is read back from each formatted conversation."""
    back = read_back(format_conversations(rows, loss_role))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.encode(said, "UTF-8"), 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2(F.encode("loss_text", "UTF-8"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
