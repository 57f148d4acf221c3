"""Chat formatting with quotation linking.

A line's quote level is the number of ``>`` it opens with.  Maximal runs of lines of one level (1 or more) are quoted passages; a passage, normalised (A-Z
lower-cased, white space to single spaces, ends trimmed), is hashed and joined to the earliest message of its conversation that holds it as its whole
body or as one of its lines.  A passage of more lines that finds none is joined, by the hash of its lines (normalised, empty ones left out), to the earliest message
that holds the same lines one after the other.  A message's parent is the latest earlier message quoted at its lowest linked level.  Threads follow parents up to
their root by pointer doubling; the reply order of a conversation is by (root, turn), so a reply stands in the thread that it quotes.

Only messages with a quote are cut into lines; the index of originals is reduced to one row for each hash before the join, so the join is one to one however often a
line recurs; runs of lines are hashed only of the lengths that the conversation's open passages have, and reduced likewise.  Conversations are rendered in parts of ``PART`` messages, cut by position in the reply order (a sort by ranges, then two-level
ranks), so no task gathers a whole long one and the parts one after the other are the conversation.
All of it is DataFrame code.

Edge cases: a null text is an empty message; a null role is rendered as an empty role; repeated rows are messages of their own with the same links; messages with equal turn stand in
role and text order; quotes of nothing known, or of parts of lines, stay unlinked and are still left out of the body; null conversation ids form one conversation;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE, lower_ascii, shuffle_partitions, stored

MARK, PART = r"^[ \t]*(>[ \t]*)+", 64


def level_of(line):
    return F.length(F.regexp_replace(F.regexp_extract(line, MARK, 0), "[^>]", ""))


def normal(text):
    return F.trim(F.regexp_replace(lower_ascii(text), SPACE, " "))


def messages(talk: DataFrame) -> DataFrame:
    """``conv_id, turn, role, text, body, quote_level``: the body is what is not quoted, trimmed."""
    rows = talk.select("conv_id", "turn", "role", F.coalesce("text", F.lit("")).alias("text"))
    lines = F.split("text", "\n", -1)
    own = F.array_join(F.filter(lines, lambda x: level_of(x) == 0), "\n")
    body = F.regexp_replace(own, r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")
    return rows.select("conv_id", "turn", "role", "text", body.alias("body"), F.array_max(F.transform(lines, level_of)).alias("quote_level"))


def passages(rows: DataFrame) -> DataFrame:
    """``conv_id, turn, text, level, passage, lines``: the quoted runs of the distinct messages that quote, and their normalised lines."""
    lines = rows.filter("quote_level > 0").select("conv_id", "turn", "text").distinct()
    lines = lines.select("conv_id", "turn", "text", F.posexplode(F.split("text", "\n", -1)).alias("pos", "line"))
    lines = lines.withColumn("level", level_of(F.col("line"))).filter("level > 0").withColumn("line", F.regexp_replace("line", MARK, ""))
    run = F.col("pos") - F.row_number().over(Window.partitionBy("conv_id", "turn", "text", "level").orderBy("pos"))
    runs = lines.withColumn("run", run).groupBy("conv_id", "turn", "text", "level", "run").agg(F.sort_array(F.collect_list(F.struct("pos", "line"))).alias("x"))
    quoted = F.transform("x", lambda v: v["line"])
    return runs.select("conv_id", "turn", "text", "level", normal(F.array_join(quoted, " ")).alias("passage"), filled(quoted).alias("lines")).filter("passage <> ''")


def filled(lines):
    return F.filter(F.transform(lines, normal), lambda x: x != "")


def run_hash(lines):
    return F.sha2(F.array_join(lines, "\n"), 256)


def originals(rows: DataFrame) -> DataFrame:
    """``conv, held, first``: the earliest turn of a conversation for each whole body and each line, by hash."""
    pieces = F.array_union(F.array(F.col("body")), F.split("body", "\n", -1))
    held = rows.select("conv_id", "turn", F.explode(F.array_distinct(F.transform(pieces, normal))).alias("piece")).filter("piece <> ''")
    return held.groupBy(F.col("conv_id").alias("conv"), F.sha2("piece", 256).alias("held")).agg(F.min("turn").alias("first"))


def runs_held(rows: DataFrame, quotes: DataFrame) -> DataFrame:
    """``conv, held, first``: the earliest turn of a conversation for each run of body lines as long as one of the ``quotes`` (``conv_id, n_lines``)."""
    sizes = quotes.groupBy(F.col("conv_id").alias("conv")).agg(F.collect_set("n_lines").alias("sizes"))
    bodies = rows.select("conv_id", "turn", filled(F.split("body", "\n", -1)).alias("lines")).filter(F.size("lines") > 1)
    bodies = bodies.join(sizes, F.col("conv_id").eqNullSafe(F.col("conv")))
    fitting = F.filter("sizes", lambda k: k <= F.size("lines"))
    runs = F.flatten(F.transform(fitting, lambda k: F.transform(F.sequence(F.lit(1), F.size("lines") - k + 1), lambda i: run_hash(F.slice("lines", i, k)))))
    return bodies.select("conv", "turn", F.explode(F.array_distinct(runs)).alias("held")).groupBy("conv", "held").agg(F.min("turn").alias("first"))


def linked(talk: DataFrame) -> DataFrame:
    """``conv_id, turn, role, body, quote_level, n_quotes, n_linked, parent_turn, root_turn, formatted`` for each message."""
    rows = messages(talk)
    found = passages(rows)
    hits = found.join(originals(rows), F.col("conv_id").eqNullSafe(F.col("conv")) & (F.sha2("passage", 256) == F.col("held")) & (F.col("first") < F.col("turn")), "left")
    hits = stored(hits.select("conv_id", "turn", "text", "level", "first", F.size("lines").alias("n_lines"), run_hash(F.col("lines")).alias("run")), "chat-hits")
    unmet = hits.filter("first is null and n_lines > 1")
    if not unmet.isEmpty():
        held = runs_held(rows, unmet).withColumnRenamed("first", "began")
        hits = hits.join(held, F.col("conv_id").eqNullSafe(F.col("conv")) & (F.col("run") == F.col("held")) & (F.col("began") < F.col("turn")) & (F.col("n_lines") > 1), "left")
        hits = hits.withColumn("first", F.coalesce("first", "began"))
    best = F.max(F.when(F.col("first").isNotNull(), F.struct((-F.col("level")).alias("near"), F.col("first").alias("first"))))
    links = hits.groupBy("conv_id", "turn", "text").agg(F.count("*").alias("n_quotes"), F.count("first").alias("n_linked"), best.alias("best"))
    links = stored(links.select(F.col("conv_id").alias("c"), F.col("turn").alias("t"), F.col("text").alias("x"), "n_quotes", "n_linked", F.col("best.first").alias("parent_turn")), "chat-links")
    # threads: turn -> parent for turns that have one, doubled until no parent has a parent
    up = links.filter("parent_turn is not null").groupBy("c", "t").agg(F.max("parent_turn").alias("root_turn"))
    up = stored(up, "chat-roots")
    while True:
        above = up.select(F.col("c").alias("c2"), F.col("t").alias("t2"), F.col("root_turn").alias("higher"))
        step = up.join(above, F.col("c").eqNullSafe(F.col("c2")) & (F.col("root_turn") == F.col("t2")), "left")
        step = stored(step.select("c", "t", F.coalesce("higher", "root_turn").alias("root_turn"), F.col("higher").isNotNull().alias("moved")), "chat-roots")
        up = step.drop("moved")
        if step.filter("moved").isEmpty():
            break
    out = rows.join(links, F.col("conv_id").eqNullSafe(F.col("c")) & F.col("turn").eqNullSafe(F.col("t")) & (F.col("text") == F.col("x")), "left").drop("c", "t")
    out = out.join(up, F.col("conv_id").eqNullSafe(F.col("c")) & F.col("turn").eqNullSafe(F.col("t")), "left")
    form = F.concat(F.lit("<|start|>"), F.coalesce("role", F.lit("")), F.lit("\n"), F.col("body"), F.lit("<|end|>\n"))
    zero = F.lit(0).cast("long")
    return out.select(
        "conv_id", "turn", "role", "body", "quote_level", F.coalesce("n_quotes", zero).alias("n_quotes"), F.coalesce("n_linked", zero).alias("n_linked"),
        "parent_turn", F.coalesce("root_turn", "turn").alias("root_turn"), form.alias("formatted"),
    )


def in_order(talk: DataFrame) -> DataFrame:
    """``conv_id, root_turn, turn, role, formatted, position`` for each message: its place in the reply order of its conversation, from 0."""
    order = ["root_turn", "turn", "role", "formatted", "tie"]
    rows = stored(linked(talk).select("conv_id", *order[:-1]), "chat-linked").withColumn("tie", F.monotonically_increasing_id())
    rows = rows.repartitionByRange(shuffle_partitions(talk.sparkSession), "conv_id", *order).withColumn("bin", F.spark_partition_id())
    rows = stored(rows, "chat-ranges")
    within = F.row_number().over(Window.partitionBy("conv_id", "bin").orderBy(*order))
    before = F.sum("m").over(Window.partitionBy("c").orderBy("b").rowsBetween(Window.unboundedPreceding, -1))
    bins = rows.groupBy(F.col("conv_id").alias("c"), F.col("bin").alias("b")).agg(F.count("*").alias("m")).select("c", "b", F.coalesce(before, F.lit(0)).alias("before"))
    rows = rows.withColumn("within", within).join(bins, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("bin") == F.col("b")))
    return rows.select("conv_id", *order[:-1], (F.col("before") + F.col("within") - 1).alias("position"))


def conversations(talk: DataFrame) -> DataFrame:
    """``conv_id, part, n_messages, rendered``: messages in reply order, quotes left out, ``PART`` to a part."""
    rows = in_order(talk).withColumn("part", F.floor(F.col("position") / F.lit(PART)))
    order = F.sort_array(F.collect_list(F.struct("position", "formatted")))
    return rows.groupBy("conv_id", "part").agg(F.count("*").alias("n_messages"), F.array_join(F.transform(order, lambda m: m["formatted"]), "").alias("rendered"))


def op3_chat_format(spark, sf_dir):
    return linked(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def quoting(talk: DataFrame) -> DataFrame:
    """The conversations with each message quoting the text before it, for tables that hold no quote."""
    before = F.lag("text").over(Window.partitionBy("conv_id").orderBy("turn", "role", "text"))
    quote = F.concat(F.lit("> "), F.replace("before", F.lit("\n"), F.lit("\n> ")), F.lit("\n"), F.coalesce("text", F.lit("")))
    return talk.withColumn("before", before).select("conv_id", "turn", "role", F.when(F.col("before").isNull(), F.col("text")).otherwise(quote).alias("text"))


def op3_chat_quoted(spark, sf_dir):
    return linked(quoting(spark.read.parquet(f"{sf_dir}/conversations.parquet")))


def op3_chat_conversations(spark, sf_dir):
    return conversations(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


_PIECES = r"""
WITH m AS (
  SELECT conv_id, turn, role, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS lines FROM conversations),
lv AS (
  SELECT *, list_transform(lines, lambda x: length(regexp_replace(regexp_extract(x, '^[ \t]*(>[ \t]*)+'), '[^>]', '', 'g'))) AS lvs FROM m),
b AS (
  SELECT conv_id, turn, role, text, list_max(lvs) AS quote_level, lines, lvs,
    regexp_replace(array_to_string(list_filter(lines, lambda x: regexp_extract(x, '^[ \t]*(>[ \t]*)+') = ''), chr(10)), '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') AS body FROM lv),
q AS (
  SELECT DISTINCT conv_id, turn, text, lines, lvs FROM b WHERE quote_level > 0),
ql AS (
  SELECT conv_id, turn, text, pos, lines[pos] AS line, lvs[pos] AS level FROM (SELECT *, unnest(range(1, len(lines) + 1)) AS pos FROM q)),
r AS (
  SELECT *, pos - row_number() OVER (PARTITION BY conv_id, turn, text, level ORDER BY pos) AS run FROM ql WHERE level > 0),
p AS (
  SELECT conv_id, turn, text, level, trim(regexp_replace(translate(string_agg(regexp_replace(line, '^[ \t]*(>[ \t]*)+', ''), ' ' ORDER BY pos),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+', ' ', 'g')) AS passage FROM r GROUP BY conv_id, turn, text, level, run),
o AS (
  SELECT conv_id, piece, min(turn) AS first FROM (
    SELECT conv_id, turn, trim(regexp_replace(translate(unnest(list_concat([body], string_split(body, chr(10)))),
      'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+', ' ', 'g')) AS piece FROM b) WHERE piece <> '' GROUP BY conv_id, piece),
"""


def _oracle(of_messages: str, result: str) -> str:
    """Own SQL: the lines and pieces as above, then runs of lines, roots by recursion, and null ids as one conversation."""
    normed = lambda x: f"trim(regexp_replace(translate({x}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+', ' ', 'g'))"
    cut = lambda x: f"list_filter(list_transform({x}, lambda y: {normed('y')}), lambda y: y <> '')"
    fenced = lambda x: f"chr(10) || array_to_string({x}, chr(10)) || chr(10)"
    return "WITH RECURSIVE " + _PIECES.replace("FROM conversations)", f"FROM ({of_messages}))", 1).removeprefix("\nWITH ") + f"""
p2 AS (
  SELECT row_number() OVER () AS id, *, {normed("array_to_string(quoted, ' ')")} AS passage2, {cut("quoted")} AS ls FROM (
    SELECT conv_id, turn, text, level, list(regexp_replace(line, '^[ \\t]*(>[ \\t]*)+', '') ORDER BY pos) AS quoted FROM r GROUP BY conv_id, turn, text, level, run)),
s AS (
  SELECT conv_id, turn, {cut("string_split(body, chr(10))")} AS ls FROM b),
w AS (
  SELECT p2.*, o.first AS whole FROM p2 LEFT JOIN o ON p2.conv_id IS NOT DISTINCT FROM o.conv_id AND passage2 = o.piece AND o.first < p2.turn WHERE passage2 <> ''),
g AS (
  SELECT w.id, min(s.turn) AS began FROM w JOIN s ON w.conv_id IS NOT DISTINCT FROM s.conv_id AND s.turn < w.turn AND len(w.ls) > 1
    AND contains({fenced("s.ls")}, {fenced("w.ls")}) GROUP BY w.id),
h AS (
  SELECT w.conv_id, w.turn, w.text, level, coalesce(whole, began) AS first FROM w LEFT JOIN g USING (id)),
l AS (
  SELECT conv_id, turn, text, count(*) AS n_quotes, count(first) AS n_linked, arg_max(first, (1000000 - level) * 1000000 + first) FILTER (first IS NOT NULL) AS parent_turn
  FROM h GROUP BY conv_id, turn, text),
up AS (
  SELECT conv_id, turn, max(parent_turn) AS parent FROM l WHERE parent_turn IS NOT NULL GROUP BY conv_id, turn),
above AS (
  SELECT conv_id, turn, parent AS root FROM up
  UNION ALL SELECT above.conv_id, above.turn, up.parent FROM above JOIN up ON above.conv_id IS NOT DISTINCT FROM up.conv_id AND above.root = up.turn),
roots AS (
  SELECT conv_id, turn, min(root) AS root FROM above GROUP BY conv_id, turn),
f AS (
  SELECT b.*, coalesce(n_quotes, 0) AS n_quotes, coalesce(n_linked, 0) AS n_linked, parent_turn, coalesce(root, b.turn) AS root_turn,
    '<|start|>' || coalesce(b.role, '') || chr(10) || b.body || '<|end|>' || chr(10) AS formatted
  FROM b LEFT JOIN roots ON b.conv_id IS NOT DISTINCT FROM roots.conv_id AND b.turn IS NOT DISTINCT FROM roots.turn
    LEFT JOIN l ON b.conv_id IS NOT DISTINCT FROM l.conv_id AND b.turn IS NOT DISTINCT FROM l.turn AND b.text = l.text),
n AS (
  SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY root_turn NULLS FIRST, turn NULLS FIRST, role NULLS FIRST, formatted) - 1 AS position FROM f)
{result}
"""


_MESSAGES = "SELECT conv_id, turn, role, body, quote_level, n_quotes, n_linked, parent_turn, root_turn, formatted FROM f"
_RENDERED = f"SELECT conv_id, position // {PART} AS part, count(*) AS n_messages, string_agg(formatted, '' ORDER BY position) AS rendered FROM n GROUP BY conv_id, part"
_QUOTED = """SELECT conv_id, turn, role, CASE WHEN before IS NULL THEN text ELSE '> ' || replace(before, chr(10), chr(10) || '> ') || chr(10) || coalesce(text, '') END AS text
  FROM (SELECT *, lag(text) OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS before FROM conversations)"""
ORACLE, CONVERSATIONS_ORACLE = _oracle("SELECT * FROM conversations", _MESSAGES), _oracle("SELECT * FROM conversations", _RENDERED)
QUOTED_ORACLE = _oracle(_QUOTED, _MESSAGES)
