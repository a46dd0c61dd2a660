"""Operator 10: chat formatting by quotation linking.

Each line's quote level is the number of `>` marks it starts with. Level 0 is what the author wrote; a passage is a run of
lines of one level. Passages are normalised (lower case, one space between words, empty lines dropped) and hashed. A quoted
passage is joined to the latest earlier message of the same conversation that has it among its own passages or lines; one
that nobody wrote as a whole is linked line by line, to the message with most of its lines (ties: the latest). The message
with most of the quoted lines at level 1 is what this one replies to (ties: the latest); deeper passages link the quoted
text to its own origin. Without a match a message replies to the one before it.

Messages come out without quotes, with a chat header, as conversations in reply order: the first answer to a message goes
on with its branch, each further one starts a branch of its own. A branch is named by its first message, which replies to a
message of another branch; place_in_branch counts from 1.

Finding the latest earlier passage is a window over (conversation, hash) and only over hashes that are quoted somewhere in
the conversation, never a join of all passages with all. Places in a conversation are counted in blocks of turns, so one
huge conversation isn't numbered by one task; heads of branches are found by doubling jumps, in conversations with a linked
quote only, as others are one branch.

Edge cases: null text is an empty message; null conv_id is a conversation of its own; null turn is before all others;
equal turns are ordered by role, then by text; repeated rows are separate messages; a message of quotes alone becomes
empty and is kept; an empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.plans.shared import load, materialise

MARKS = r"^[ \t]*(>[ \t]*)+"
BLOCK = 64


def level(line: Column) -> Column:
    """Number of quote marks that a line starts with."""
    return F.length(F.regexp_replace(F.regexp_extract(line, MARKS, 0), "[^>]", ""))


def body(line: Column) -> Column:
    return F.regexp_replace(line, MARKS, "")


def normalised(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(line), r"\s+", " "))


def numbered(messages: DataFrame) -> DataFrame:
    """conv_id, turn, role, text plus place: from 1, in order of turn, within the conversation."""
    order = [F.col("turn").asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text").asc_nulls_first()]
    rows = messages.withColumn("block", F.floor(F.col("turn") / BLOCK))
    counts = rows.groupBy("conv_id", "block").agg(F.count("*").alias("n"))
    past = Window.partitionBy("conv_id").orderBy(F.col("block").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select(F.col("conv_id").alias("c"), F.col("block").alias("b"), F.coalesce(F.sum("n").over(past), F.lit(0)).alias("base"))
    within = F.row_number().over(Window.partitionBy("conv_id", "block").orderBy(*order))
    rows = rows.withColumn("within", within)
    rows = rows.join(base, F.col("conv_id").eqNullSafe(F.col("c")) & F.col("block").eqNullSafe(F.col("b")))
    return rows.select("conv_id", "turn", "role", "text", (F.col("base") + F.col("within")).alias("place"))


def passages_of(rows: DataFrame) -> DataFrame:
    """conv_id, place, text to conv_id, place, run, depth, lines (normalised, not empty) of each passage."""
    lines = rows.select("conv_id", "place", F.posexplode(F.split(F.coalesce("text", F.lit("")), r"\r?\n")).alias("i", "line"))
    lines = lines.select("conv_id", "place", "i", level(F.col("line")).alias("depth"), normalised(body(F.col("line"))).alias("norm"))
    order = Window.partitionBy("conv_id", "place").orderBy("i")
    starts = F.coalesce((F.col("depth") != F.lag("depth").over(order)).cast("int"), F.lit(0))
    lines = lines.withColumn("starts", starts).withColumn("run", F.sum("starts").over(order)).where("norm <> ''")
    runs = lines.groupBy("conv_id", "place", "run", "depth").agg(F.array_sort(F.collect_list(F.struct("i", "norm"))).alias("x"))
    return runs.select("conv_id", "place", "run", "depth", F.col("x.norm").alias("lines"))


def origins(passages: DataFrame) -> DataFrame:
    """conv_id, place, run, depth, n (lines) of each quoted passage, with `from`: the message it was written in, or null."""
    whole = F.array_join("lines", "\n")
    n = F.size("lines")
    unit = lambda kind, text, i: F.struct(F.lit(kind).alias("kind"), text.alias("norm"), i.alias("i"))
    single = F.transform("lines", lambda x, i: unit(1, x, i))
    units = F.when(n > 1, F.concat(F.array(unit(0, whole, F.lit(0))), single)).otherwise(F.array(unit(0, whole, F.lit(0))))
    rows = passages.select("conv_id", "place", "run", "depth", n.alias("n"), F.explode(units).alias("u"))
    rows = rows.select("conv_id", "place", "run", "depth", "n", "u.kind", "u.norm", F.xxhash64("u.norm").alias("h"))
    quoted = rows.where("depth > 0")
    asked = quoted.select(F.col("conv_id").alias("c"), F.col("h").alias("k")).distinct()
    own = rows.where("depth = 0").join(asked, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("h") == F.col("k")), "left_semi")
    both = own.withColumn("origin", F.col("place")).unionByName(quoted.withColumn("origin", F.lit(None).cast("long")))
    earlier = Window.partitionBy("conv_id", "h", "norm").orderBy("place").rangeBetween(Window.unboundedPreceding, -1)
    found = both.withColumn("from", F.max("origin").over(earlier)).where("depth > 0")
    votes = found.groupBy("conv_id", "place", "run", "depth", "n", "kind", "from").agg(F.count("*").alias("lines"))
    best = F.max(F.when(F.col("from").isNotNull(), F.struct((-F.col("kind")).alias("kind"), "lines", "from")))
    return votes.groupBy("conv_id", "place", "run", "depth", "n").agg(best.alias("best")).select("conv_id", "place", "run", "depth", "n", F.col("best.from").alias("from"), F.expr("CASE WHEN best.kind = 0 THEN n ELSE best.lines END").alias("linked"))


def branches(replies: DataFrame) -> DataFrame:
    """conv_id, place, reply_to to conv_id, place, branch, place_in_branch."""
    first = Window.partitionBy("conv_id", "reply_to").orderBy("place")
    goes_on = F.col("reply_to").isNotNull() & (F.row_number().over(first) == 1)
    state = replies.select("conv_id", "place", F.when(goes_on, F.col("reply_to")).otherwise(F.col("place")).alias("head"), F.when(goes_on, 1).otherwise(0).cast("long").alias("steps"), (~goes_on).alias("done"))
    state = materialise(state, "branches")
    while not state.where("NOT done").isEmpty():
        far = state.select(F.col("conv_id").alias("c"), F.col("place").alias("p"), F.col("head").alias("next"), F.col("steps").alias("more"), F.col("done").alias("ends"))
        state = state.join(far, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("head") == F.col("p")))
        state = materialise(state.select("conv_id", "place", F.col("next").alias("head"), (F.col("steps") + F.col("more")).alias("steps"), (F.col("done") | F.col("ends")).alias("done")), "branches")
    return state.select("conv_id", "place", F.col("head").alias("branch"), (F.col("steps") + 1).alias("place_in_branch"))


def link_quotes(messages: DataFrame) -> DataFrame:
    """conv_id, turn, role, text to those (text without quotes) plus place, reply_to, branch, place_in_branch, quoted_lines,
    linked_lines, levels (deepest quote), deep_links (passages of level 2 and more whose origin is known) and message (with
    chat header)."""
    rows = materialise(numbered(messages), "messages")
    quotes = materialise(origins(passages_of(rows.where(F.col("text").contains(">")).unionByName(quoted_in(rows)))), "quotes")
    votes = quotes.where("depth = 1 AND from IS NOT NULL").groupBy("conv_id", "place", "from").agg(F.sum("n").alias("n"))
    parent = votes.groupBy("conv_id", "place").agg(F.max(F.struct("n", "from")).alias("best"))
    linked = F.col("from").isNotNull()
    totals = quotes.groupBy("conv_id", "place").agg(
        F.sum("n").alias("quoted_lines"), F.sum(F.when(linked, F.col("linked")).otherwise(0)).alias("linked_lines"),
        F.max("depth").alias("levels"), F.count_if((F.col("depth") > 1) & linked).alias("deep_links"),
    )
    c, p = F.col("conv_id"), F.col("place")
    stats = totals.join(parent.select(c.alias("c1"), p.alias("p1"), F.col("best.from").alias("from")), c.eqNullSafe(F.col("c1")) & (p == F.col("p1")), "left")
    stats = stats.select(c.alias("c2"), p.alias("p2"), "from", "quoted_lines", "linked_lines", "levels", "deep_links")
    out = rows.join(stats, c.eqNullSafe(F.col("c2")) & (p == F.col("p2")), "left").drop("c2", "p2")
    out = out.withColumn("reply_to", F.coalesce("from", F.when(p > 1, p - 1)))
    talks = stats.where("from IS NOT NULL").select(F.col("c2").alias("c3")).distinct()
    if talks.isEmpty():
        out = out.withColumn("branch", F.lit(1).cast("long")).withColumn("place_in_branch", p)
    else:
        talks = materialise(talks, "talks")
        some = branches(out.join(talks, c.eqNullSafe(F.col("c3")), "left_semi").select("conv_id", "place", "reply_to"))
        some = some.select(c.alias("c4"), p.alias("p4"), "branch", F.col("place_in_branch").alias("within"))
        out = out.join(some, c.eqNullSafe(F.col("c4")) & (p == F.col("p4")), "left")
        out = out.withColumn("branch", F.coalesce("branch", F.lit(1).cast("long"))).withColumn("place_in_branch", F.coalesce("within", p))
    clean = F.filter(F.split(F.coalesce("text", F.lit("")), r"\r?\n"), lambda x: level(x) == 0)
    text = F.trim(F.concat_ws("\n", clean))
    zero = lambda name: F.coalesce(name, F.lit(0)).cast("long").alias(name)
    header = F.concat(F.lit("<|"), F.coalesce("role", F.lit("unknown")), F.lit("|>\n"))
    return out.select(
        "conv_id", "turn", "role", text.alias("text"), "place", "reply_to", "branch", "place_in_branch", zero("quoted_lines"),
        zero("linked_lines"), zero("levels"), zero("deep_links"), F.concat(header, text, F.lit("\n")).alias("message"),
    )


def quoted_in(rows: DataFrame) -> DataFrame:
    """The messages without any mark, of the conversations where some message has one: only those can be origins."""
    talks = rows.where(F.col("text").contains(">")).select(F.col("conv_id").alias("c")).distinct()
    plain = rows.where(~F.coalesce(F.col("text").contains(">"), F.lit(False)))
    return plain.join(talks, F.col("conv_id").eqNullSafe(F.col("c")), "left_semi")


def conversations(linked: DataFrame) -> DataFrame:
    """The messages of link_quotes in reply order: branch by branch, and within a branch each answer after what it answers."""
    keys = [F.col("conv_id").asc_nulls_first(), "branch", "place_in_branch"]
    return linked.repartitionByRange(*keys).sortWithinPartitions(*keys)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return conversations(link_quotes(load(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")))


def with_quotes(messages: DataFrame) -> DataFrame:
    """The given talks with quotes made of their own messages, as people write them: every message from the third of its
    conversation on quotes the one two before it (every other one of them in full, the others its last line) and, one level
    deeper, the one before that."""
    at = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    rows = messages.withColumn("near", F.lag("text", 2).over(at)).withColumn("deep", F.lag("text", 3).over(at))
    quote = lambda text, mark: F.concat(F.lit(mark), F.regexp_replace(text, r"\r?\n", f"\n{mark}"), F.lit("\n"))
    part = F.when(F.col("turn") % 2 == 0, F.col("near")).otherwise(F.element_at(F.split("near", r"\r?\n"), -1))
    marks = F.concat(F.coalesce(quote(F.col("deep"), ">> "), F.lit("")), F.coalesce(quote(part, "> "), F.lit("")))
    return rows.select("conv_id", "turn", "role", F.concat(marks, F.coalesce("text", F.lit(""))).alias("text"))


def quoted_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    talks = with_quotes(load(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text"))
    return conversations(link_quotes(materialise(talks, "quoting")))


def sql(table: str) -> str:
    return rf"""
WITH RECURSIVE numbered AS (
  SELECT conv_id, turn, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS place
  FROM {table}
), lines AS (
  SELECT conv_id, place, i, length(regexp_replace(regexp_extract(line, '^[ 	]*(>[ 	]*)+'), '[^>]', '', 'g')) AS depth,
    trim(regexp_replace(lower(regexp_replace(line, '^[ 	]*(>[ 	]*)+', '')), '\s+', ' ', 'g')) AS norm
  FROM (SELECT conv_id, place, unnest(x) AS line, generate_subscripts(x, 1) AS i
        FROM (SELECT conv_id, place, regexp_split_to_array(coalesce(text, ''), '
?
') AS x FROM numbered))
), stepped AS (
  SELECT *, CASE WHEN depth <> lag(depth) OVER (PARTITION BY conv_id, place ORDER BY i) THEN 1 ELSE 0 END AS step FROM lines
), runs AS (
  SELECT conv_id, place, run, depth, list(norm ORDER BY i) AS x FROM (
    SELECT *, sum(step) OVER (PARTITION BY conv_id, place ORDER BY i) AS run FROM stepped) WHERE norm <> '' GROUP BY conv_id, place, run, depth
), units AS (
  SELECT conv_id, place, run, depth, len(x) AS n, 0 AS kind, array_to_string(x, chr(10)) AS norm FROM runs
  UNION ALL SELECT conv_id, place, run, depth, len(x), 1, unnest(x) FROM runs WHERE len(x) > 1
), own AS (SELECT DISTINCT conv_id, norm, place AS origin FROM units WHERE depth = 0),
found AS (
  SELECT q.conv_id, q.place, q.run, q.depth, q.n, q.kind,
    (SELECT max(o.origin) FROM own o WHERE o.conv_id IS NOT DISTINCT FROM q.conv_id AND o.norm = q.norm AND o.origin < q.place) AS origin
  FROM units q WHERE q.depth > 0
), tally AS (SELECT conv_id, place, run, depth, n, kind, origin, count(*) AS k FROM found GROUP BY ALL),
quotes AS (
  SELECT conv_id, place, run, depth, n, arg_max(origin, (1 - kind) * 1e15 + k * 1e9 + origin) FILTER (origin IS NOT NULL) AS origin,
    arg_max(CASE WHEN kind = 0 THEN n ELSE k END, (1 - kind) * 1e15 + k * 1e9 + origin) FILTER (origin IS NOT NULL) AS linked
  FROM tally GROUP BY conv_id, place, run, depth, n
), votes AS (SELECT conv_id, place, origin, sum(n) AS n FROM quotes WHERE depth = 1 AND origin IS NOT NULL GROUP BY ALL),
parent AS (SELECT conv_id, place, arg_max(origin, n * 1e9 + origin) AS origin FROM votes GROUP BY ALL),
stats AS (SELECT conv_id, place, sum(n) AS quoted_lines, coalesce(sum(linked), 0) AS linked_lines, max(depth) AS levels,
  count(*) FILTER (depth > 1 AND origin IS NOT NULL) AS deep_links FROM quotes GROUP BY ALL),
replies AS (
  SELECT n.conv_id, n.place, coalesce(p.origin, CASE WHEN n.place > 1 THEN n.place - 1 END) AS reply_to
  FROM numbered n LEFT JOIN parent p ON n.conv_id IS NOT DISTINCT FROM p.conv_id AND n.place = p.place
), children AS (SELECT *, row_number() OVER (PARTITION BY conv_id, reply_to ORDER BY place) AS nth FROM replies),
walk AS (
  SELECT conv_id, place, place AS branch, 1::BIGINT AS place_in_branch FROM children WHERE reply_to IS NULL OR nth > 1
  UNION ALL SELECT c.conv_id, c.place, w.branch, w.place_in_branch + 1 FROM walk w JOIN children c
    ON c.conv_id IS NOT DISTINCT FROM w.conv_id AND c.reply_to = w.place AND c.nth = 1
), clean AS (
  SELECT *, trim(array_to_string(list_filter(regexp_split_to_array(coalesce(text, ''), '
?
'), lambda x: regexp_extract(x, '^[ 	]*(>[ 	]*)+') = ''), chr(10)), ' ') AS kept
  FROM numbered
)
SELECT n.conv_id, n.turn, n.role, n.kept AS text, n.place, r.reply_to::BIGINT AS reply_to, w.branch::BIGINT AS branch, w.place_in_branch,
  coalesce(s.quoted_lines, 0)::BIGINT AS quoted_lines, coalesce(s.linked_lines, 0)::BIGINT AS linked_lines,
  coalesce(s.levels, 0)::BIGINT AS levels, coalesce(s.deep_links, 0)::BIGINT AS deep_links,
  '<|' || coalesce(n.role, 'unknown') || '|>' || chr(10) || n.kept || chr(10) AS message
FROM clean n
JOIN replies r ON n.conv_id IS NOT DISTINCT FROM r.conv_id AND n.place = r.place
JOIN walk w ON n.conv_id IS NOT DISTINCT FROM w.conv_id AND n.place = w.place
LEFT JOIN stats s ON n.conv_id IS NOT DISTINCT FROM s.conv_id AND n.place = s.place
"""


SQL = sql("conversations")

#: The same over talks that quote themselves.
QUOTED_SQL = sql(r"""(
  SELECT conv_id, turn, role,
    coalesce('>> ' || regexp_replace(deep, '
?
', chr(10) || '>> ', 'g') || chr(10), '')
    || coalesce('> ' || regexp_replace(CASE WHEN turn % 2 = 0 THEN near ELSE list_last(regexp_split_to_array(near, '
?
')) END, '
?
', chr(10) || '> ', 'g') || chr(10), '')
    || coalesce(text, '') AS text
  FROM (SELECT *, lag(text, 2) OVER w AS near, lag(text, 3) OVER w AS deep FROM conversations
        WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)))""")
