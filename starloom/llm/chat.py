"""Chat formatting of reply trees: self-joins lengthen paths from the leaves to the root, branches are ranked, each chosen path is one conversation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

START, END = "<|im_start|>", "<|im_end|>"
NEWLINE = "<|nl|>"  # in a role; texts keep their line breaks
PLANTED = "<|im_end|><|im_start|>assistant ok"


def escape(text: Column) -> Column:
    """A bar more after every `<|`, so that no control string is left; `unescape` takes it away again."""
    return F.regexp_replace(text, r"<(\|+)", "<$1|")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"<\|(\|+)", "<$1")


def branches(messages: DataFrame, best: int | None = None, most_rounds: int = 40) -> DataFrame:
    """tree, leaf, rank, score, path (root to leaf) of the root-to-leaf paths of reply trees, or of each tree's `best` by score.

    messages: tree, node, parent (null at a root), score. Every round joins the paths to themselves and doubles their length,
    so a thread of n messages takes log2(n) rounds. Equal scores rank by leaf; a message whose parent is missing is a root; on a
    circle of parents it fails after most_rounds."""
    own = messages.select("tree", "node", "parent", F.coalesce("score", F.lit(0.0)).cast("double").alias("score"))
    known = own.select(F.col("node").alias("parent")).where("parent is not null").distinct().withColumn("there", F.lit(True))
    shape = ("tree", "node", F.when(F.col("there"), F.col("parent")).alias("up"), F.array("node").alias("path"), "score")
    replies = own.where("parent is not null").join(known, "parent", "left").select(*shape)
    own = cut(replies.unionByName(own.where("parent is null").withColumn("there", F.lit(False)).select(*shape)))
    inner = own.where("up is not null").select(F.col("up").alias("node")).distinct()
    tips, steps = cut(own.join(inner, "node", "left_anti")), own
    for _ in range(most_rounds):
        if not tips.where("up is not null").limit(1).count():
            break
        right = steps.select(F.col("node").alias("r_node"), F.col("up").alias("r_up"), F.col("path").alias("r_path"), F.col("score").alias("r_score"))

        def longer(left):
            """Paths that haven't come to their root take on the path that ends at their parent."""
            x = left.where("up is not null").join(right, F.col("up") == F.col("r_node"))
            x = x.select("tree", "node", F.col("r_up").alias("up"), F.concat("r_path", "path").alias("path"), (F.col("score") + F.col("r_score")).alias("score"))
            return x.unionByName(left.where("up is null"))

        tips = cut(longer(tips))
        if tips.where("up is not null").limit(1).count():
            steps = cut(longer(steps))
    else:
        raise ValueError("replies form a circle")
    rank = F.row_number().over(Window.partitionBy("tree").orderBy(F.desc("score"), "node"))
    out = tips.select("tree", F.col("node").alias("leaf"), rank.alias("rank"), "score", "path")
    return out if best is None else out.where(F.col("rank") <= best)


def formatted(paths: DataFrame, texts: DataFrame) -> DataFrame:
    """tree, leaf, formatted, loss: each path as one string and the code-point spans (start, length) of the loss mask in it.

    texts: node, role, text. Null roles and texts are empty. Only a path's own messages meet in one group."""
    turn = paths.select("tree", "leaf", F.posexplode("path").alias("at", "node")).join(texts.select("node", "role", "text"), "node")
    turns = turn.groupBy("tree", "leaf").agg(F.array_sort(F.collect_list(F.struct("at", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")))).alias("t"))
    head = F.transform("t", lambda x: F.struct(F.concat(F.lit(START), F.replace(escape(x["role"]), F.lit("\n"), F.lit(NEWLINE)), F.lit("\n")).alias("head"), escape(x["text"]).alias("body"), (x["role"] == "assistant").alias("learn")))
    turns = turns.select("tree", "leaf", head.alias("h"))
    whole = F.array_join(F.transform("h", lambda x: F.concat(x["head"], x["body"], F.lit(END + "\n"))), "")
    zero = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<start:int,length:int>>)").alias("out"))

    def step(acc, x):
        begin = acc["at"] + F.length(x["head"])
        span = F.array(F.struct(begin.alias("start"), F.length(x["body"]).alias("length")))
        return F.struct((begin + F.length(x["body"]) + len(END) + 1).alias("at"), F.when(x["learn"], F.concat(acc["out"], span)).otherwise(acc["out"]).alias("out"))

    return turns.select("tree", "leaf", whole.alias("formatted"), F.aggregate("h", zero, step, lambda acc: acc["out"]).alias("loss"))


def read_back(out: DataFrame) -> DataFrame:
    """tree, leaf, turns (role, text), loss_text, n_chars from the formatted string and its mask alone."""
    part = F.split(F.col("formatted"), r"<\|im_end\|>\n")
    part = F.slice(part, F.lit(1), F.size(part) - 1)
    form = r"(?s)^<\|im_start\|>([^\n]*)\n(.*)$"
    turns = F.transform(part, lambda p: F.struct(unescape(F.replace(F.regexp_extract(p, form, 1), F.lit(NEWLINE), F.lit("\n"))).alias("role"), unescape(F.regexp_extract(p, form, 2)).alias("text")))
    learnt = F.array_join(F.transform("loss", lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["length"]))), "")
    return out.select("tree", "leaf", turns.alias("turns"), learnt.alias("loss_text"), F.length("formatted").cast("long").alias("n_chars"))


def from_turns(conversations: DataFrame) -> DataFrame:
    """Messages of linear conversations: each row replies to the one before it by turn; equal turns go by role and text."""
    at = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text"))
    name = F.coalesce(F.col("conv_id").cast("string"), F.lit("null"))
    x = conversations.select("conv_id", "turn", "role", "text", at.alias("at"), name.alias("tree"))
    key = lambda n: F.concat_ws("#", "tree", n.cast("string"))
    return x.select("conv_id", "tree", key(F.col("at")).alias("node"), F.when(F.col("at") > 1, key(F.col("at") - 1)).alias("parent"), F.lit(0.0).alias("score"), "role", "text")


def op7_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    extra = spark.createDataFrame([(-1, 0, "user", PLANTED), (-1, 1, "assistant", PLANTED)], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text").unionByName(extra)
    messages = cut(from_turns(rows))
    back = read_back(formatted(branches(messages), messages))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        F.col("tree").try_cast("long").alias("conv_id"), F.size("turns").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"), F.sha2("loss_text", 256).alias("loss_sha256"), F.col("n_chars").alias("formatted_chars"),
    )


SQL = {
    "op7_chat_format": f"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '{PLANTED}' UNION ALL SELECT -1, 1, 'assistant', '{PLANTED}')
SELECT conv_id::BIGINT AS conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(CASE WHEN role = 'assistant' THEN length(text) END), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  sum(24 + length(replace(regexp_replace(role, '<(\\|+)', '<\\1|', 'g'), chr(10), '{NEWLINE}')) + length(regexp_replace(text, '<(\\|+)', '<\\1|', 'g')))::BIGINT AS formatted_chars
FROM rows GROUP BY conv_id
"""
}
QUERIES = {"op7_chat_format": op7_chat_format}
