"""Chat formatting by quotation linking, in DataFrame functions only.

Each line's quote level is parsed from its markers; own lines are the message. Quoted lines, and whole runs of lines of
one level without a blank between them (so that another wrapping does no harm), are hashed after normalisation and
joined to the message that first said them: earlier in the same conversation, else in another one.
A message answers the message that holds most of its level-1 quotes (the latest on a tie), or, without a
linked quote, the one before it. Roots and depths follow by pointer doubling; bodies come without quotes,
in an order in which every message follows what it answers.

A null conversation is a conversation of its own and a null turn comes last in it; repeated rows are messages
of their own, in any order among themselves. Null and empty texts have an empty body. Lines said by many
are kept once per message and hash, and the table of first sayings once per hash, so no pair is made that isn't
a link. A quote of a line that is said later in its conversation, or only in its own message, has no origin there: it counts as
quoted and is linked to another conversation that says it or to none, so every answer is earlier than what answers it.
Very long texts are read whole. Further columns aren't read. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from starweave.llm.text import ranked
from starweave.plans.scratch import materialize

MARKS = r"^((?:[ \t]{0,3}>)+)"
ATTRIBUTION = r"(?i)^[ \t>]*(on|am|le|el)\b.{0,200}\b(wrote|schrieb|a écrit|escribió)[ ]?:[ \t]*$"


def quote_level(line: Column) -> Column:
    """Number of nested quote marks that begin a line."""
    return F.length(F.translate(F.regexp_extract(line, MARKS, 1), " \t", ""))


def unquoted(line: Column) -> Column:
    return F.regexp_replace(line, MARKS + "[ ]?", "")


def normalized(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(line), r"[^\p{L}\p{N}]+", " "))


def _same(a: str, b: str) -> Column:
    return F.col(a).eqNullSafe(F.col(b))


def levelled(text: Column) -> Column:
    """Array of (raw, level), one per line; a line that attributes the deeper quote directly below it has level -1."""
    raws = F.split(text, "\n")

    def line(raw: Column, below: Column) -> Column:
        heads = raw.rlike(ATTRIBUTION) & (F.coalesce(quote_level(below), F.lit(0)) > quote_level(raw))
        return F.struct(raw.alias("raw"), F.when(heads, F.lit(-1)).otherwise(quote_level(raw)).alias("level"))

    return F.zip_with(raws, F.slice(raws, 2, F.size(raws)), line)


def parsed_lines(messages: DataFrame) -> DataFrame:
    """(conv_id, pos, level, h, run): hashes of every line with words, and of the run it stands in."""
    lines = messages.select("conv_id", "pos", F.posexplode(levelled(F.col("text"))).alias("i", "x"))
    lines = lines.select("conv_id", "pos", "i", F.col("x.level").alias("level"), normalized(unquoted(F.col("x.raw"))).alias("norm"))
    within = W.partitionBy("conv_id", "pos").orderBy("i")
    blank = F.length("norm") == 0
    starts = blank | F.lag(blank, 1, True).over(within) | (F.col("level") != F.lag("level").over(within))
    lines = lines.withColumn("n", F.sum(starts.cast("int")).over(within)).filter(~blank & (F.col("level") >= 0))
    runs = lines.groupBy("conv_id", "pos", "n", "level").agg(F.array_sort(F.collect_list(F.struct("i", "norm")))["norm"].alias("norms"))
    return runs.select("conv_id", "pos", "level", F.xxhash64(F.array_join("norms", " ")).alias("run"), F.explode("norms").alias("norm")).select("conv_id", "pos", "level", F.xxhash64("norm").alias("h"), "run")


def linked_quotes(lines: DataFrame) -> DataFrame:
    """(conv_id, pos, level, h, origin_conv, origin_pos): quoted lines and the message that first said them or their run.
    An origin in the same conversation is earlier than the quote."""
    own = lines.filter("level = 0").select("conv_id", "pos", F.explode(F.array("h", "run")).alias("key"))
    here = own.groupBy(F.col("conv_id").alias("c"), F.col("key").alias("oh")).agg(F.min("pos").alias("first_here"))
    anywhere = here.groupBy(F.col("oh").alias("ah")).agg(F.min(F.struct("c", "first_here")).alias("first"))
    quoted = lines.filter("level > 0").select("conv_id", "pos", "level", "h", F.posexplode(F.array("h", "run")).alias("kind", "key")).distinct()
    found = quoted.join(here, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("key") == F.col("oh")) & (F.col("first_here") < F.col("pos")), "left").drop("c", "oh")
    found = materialize(found.join(anywhere, F.col("key") == F.col("ah"), "left").drop("ah"), "found")
    # The first conversation of all may be the quote's own, where it isn't earlier: then the first of the others.
    open_ = found.filter(F.col("first_here").isNull() & F.col("first").isNotNull() & F.col("conv_id").eqNullSafe(F.col("first.c")))
    wanted = open_.select(F.col("key").alias("ok"), F.col("first.c").alias("not_c")).distinct()
    others = here.join(wanted, (F.col("oh") == F.col("ok")) & ~F.col("c").eqNullSafe(F.col("not_c"))).groupBy("ok").agg(F.min(F.struct("c", "first_here")).alias("other"))
    found = found.join(others, F.col("key") == F.col("ok"), "left")
    local = F.col("first_here").isNotNull()
    far = F.when(F.col("conv_id").eqNullSafe(F.col("first.c")), F.col("other")).otherwise(F.col("first"))
    origin = F.when(local, F.struct(F.col("conv_id").alias("c"), "first_here")).otherwise(far)
    rank = F.when(local, F.col("kind")).when(far.isNotNull(), F.col("kind") + 2).otherwise(4)
    found = found.withColumns({"origin": origin, "rank": rank})
    best = found.groupBy("conv_id", "pos", "level", "h").agg(F.min(F.struct("rank", "origin.c", "origin.first_here")).alias("o"))
    return best.select("conv_id", "pos", "level", "h", F.col("o.c").alias("origin_conv"), F.col("o.first_here").alias("origin_pos"))


def roots(parents: DataFrame, max_rounds: int = 64) -> DataFrame:
    """(conv_id, pos, root, depth) of a forest (conv_id, pos, parent): every pointer jumps to its target's
    pointer until it names a root, about log2(longest chain) joins; only rows that aren't there yet are joined."""
    top = F.col("parent").isNull()
    first = parents.select("conv_id", "pos", F.coalesce("parent", "pos").alias("root"), F.when(top, 0).otherwise(1).cast("long").alias("depth"), top.alias("final"))
    now = materialize(first, "replies")
    settled, moving = now.filter("final"), now.filter("not final")
    for _ in range(max_rounds):
        left = Observation()
        target = settled.unionByName(moving).select(F.col("conv_id").alias("c"), F.col("pos").alias("p"), F.col("root").alias("up"), F.col("depth").alias("more"), F.col("final").alias("there"))
        jumped = moving.join(target, _same("conv_id", "c") & (F.col("root") == F.col("p")))
        jumped = jumped.select("conv_id", "pos", F.col("up").alias("root"), (F.col("depth") + F.col("more")).alias("depth"), F.col("there").alias("final"))
        now = materialize(jumped.observe(left, F.count_if(~F.col("final")).alias("n")), "replies")
        settled, moving = settled.unionByName(now.filter("final")), now.filter("not final")
        if not left.get["n"]:
            return settled.drop("final")
    raise RuntimeError(f"reply chains aren't resolved after {max_rounds} rounds")


def reply_ordered(conversations: DataFrame) -> DataFrame:
    """One row per message: conv_id, turn, role, position, reply_to (a position), thread_root, depth, n_quoted,
    n_linked (distinct quoted lines, and those whose origin is known), quotes_conv (another conversation that
    is quoted), body."""
    texts = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    order = [F.col("conv_id"), F.col("turn").asc_nulls_last(), F.col("role"), F.xxhash64("text")]
    messages = materialize(ranked(texts, ["conv_id"], order, "pos"), "messages")
    lines = parsed_lines(messages)
    links = materialize(linked_quotes(lines), "quotes")
    votes = links.filter((F.col("level") == 1) & _same("conv_id", "origin_conv") & (F.col("origin_pos") < F.col("pos"))).groupBy("conv_id", "pos", "origin_pos").agg(F.count("*").alias("n"))
    answered = votes.groupBy("conv_id", "pos").agg(F.max(F.struct("n", "origin_pos"))["origin_pos"].alias("answers"))
    about = links.groupBy("conv_id", "pos").agg(F.count("*").alias("n_quoted"), F.count("origin_pos").alias("n_linked"), F.min(F.when(~_same("conv_id", "origin_conv"), F.col("origin_conv"))).alias("quotes_conv"))
    renamed = lambda df: df.withColumnsRenamed({"conv_id": "c", "pos": "p"})
    key = _same("conv_id", "c") & (F.col("pos") == F.col("p"))
    parents = messages.select("conv_id", "pos").join(renamed(answered), key, "left")
    parents = parents.select("conv_id", "pos", F.coalesce("answers", F.when(F.col("pos") > 0, F.col("pos") - 1)).alias("parent"))
    parents = materialize(parents, "parents")
    own = F.filter(levelled(F.col("text")), lambda x: x["level"] == 0)["raw"]
    out = messages.select("conv_id", "turn", "role", "pos", F.btrim(F.array_join(own, "\n"), F.lit(" \t\r\n")).alias("body"))
    out = out.join(renamed(about), key, "left").drop("c", "p").join(renamed(parents), key).drop("c", "p").join(renamed(roots(parents)), key).drop("c", "p")
    return out.select("conv_id", "turn", "role", F.col("pos").alias("position"), F.col("parent").alias("reply_to"), F.col("root").alias("thread_root"), "depth",
                      F.coalesce("n_quoted", F.lit(0)).alias("n_quoted"), F.coalesce("n_linked", F.lit(0)).alias("n_linked"), "quotes_conv", "body")


ORACLE = rf"""
WITH RECURSIVE m AS (
  SELECT conv_id, turn, role, coalesce(text, '') AS text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS LAST, role) - 1 AS pos FROM conversations),
raws AS (SELECT conv_id, pos, unnest(range(1, len(l) + 1)) AS i, unnest(l) AS raw FROM (SELECT conv_id, pos, string_split(text, chr(10)) AS l FROM m)),
marked AS (SELECT *, length(regexp_replace(regexp_extract(raw, '{MARKS}', 1), '[ \t]', '', 'g')) AS mark FROM raws),
levels AS (SELECT conv_id, pos, i, raw, CASE WHEN regexp_matches(raw, '{ATTRIBUTION}') AND coalesce(lead(mark) OVER (PARTITION BY conv_id, pos ORDER BY i), 0) > mark THEN -1 ELSE mark END AS level,
             trim(regexp_replace(lower(regexp_replace(raw, '{MARKS}[ ]?', '')), '[^\p{{L}}\p{{N}}]+', ' ', 'g')) AS norm FROM marked),
starts AS (SELECT *, norm = '' OR lag(norm = '', 1, true) OVER w OR level <> lag(level) OVER w AS fresh FROM levels WINDOW w AS (PARTITION BY conv_id, pos ORDER BY i)),
numbered AS (SELECT *, sum(fresh::INT) OVER (PARTITION BY conv_id, pos ORDER BY i) AS n FROM starts),
runs AS (SELECT conv_id, pos, n, level, string_agg(norm, ' ' ORDER BY i) AS run FROM numbered WHERE norm <> '' AND level >= 0 GROUP BY ALL),
lines AS (SELECT l.conv_id, l.pos, l.level, l.norm, r.run FROM numbered l JOIN runs r ON l.conv_id IS NOT DISTINCT FROM r.conv_id AND l.pos = r.pos AND l.n = r.n AND l.level = r.level WHERE l.norm <> ''),
here AS (SELECT conv_id, key, min(pos) AS pos FROM (SELECT conv_id, pos, unnest([norm, run]) AS key FROM lines WHERE level = 0) GROUP BY ALL),
quoted AS (SELECT DISTINCT conv_id, pos, level, norm, unnest([0, 1]) AS kind, unnest([norm, run]) AS key FROM lines WHERE level > 0),
near AS (SELECT q.*, h.pos AS op FROM quoted q LEFT JOIN here h ON q.conv_id IS NOT DISTINCT FROM h.conv_id AND q.key = h.key AND h.pos < q.pos),
far AS (SELECT n.conv_id, n.pos, n.level, n.norm, n.kind, n.key, n.op, min((h.conv_id, h.pos)) FILTER (h.key IS NOT NULL) AS other
        FROM near n LEFT JOIN here h ON n.op IS NULL AND n.key = h.key AND n.conv_id IS DISTINCT FROM h.conv_id GROUP BY ALL),
ranked AS (SELECT conv_id, pos, level, norm, CASE WHEN op IS NOT NULL THEN kind WHEN other IS NOT NULL THEN kind + 2 ELSE 4 END AS rank,
             CASE WHEN op IS NOT NULL THEN conv_id ELSE other[1] END AS oc, coalesce(op, other[2]) AS op FROM far),
links AS (SELECT conv_id, pos, level, norm, first(oc ORDER BY rank, oc, op) AS oc, first(op ORDER BY rank, oc, op) AS op FROM ranked GROUP BY ALL),
votes AS (SELECT conv_id, pos, op, count(*) AS n FROM links WHERE level = 1 AND conv_id IS NOT DISTINCT FROM oc AND op < pos GROUP BY ALL),
answered AS (SELECT conv_id, pos, max((n, op))[2] AS answers FROM votes GROUP BY ALL),
about AS (SELECT conv_id, pos, count(*) AS n_quoted, count(op) AS n_linked, min(CASE WHEN op IS NOT NULL AND conv_id IS DISTINCT FROM oc THEN oc END) AS quotes_conv FROM links GROUP BY ALL),
parents AS (SELECT m.conv_id, m.pos, coalesce(a.answers, CASE WHEN m.pos > 0 THEN m.pos - 1 END) AS parent
            FROM m LEFT JOIN answered a ON m.conv_id IS NOT DISTINCT FROM a.conv_id AND m.pos = a.pos),
tree AS (SELECT conv_id, pos, pos AS root, 0 AS depth FROM parents WHERE parent IS NULL
         UNION ALL SELECT p.conv_id, p.pos, t.root, t.depth + 1 FROM parents p JOIN tree t ON p.conv_id IS NOT DISTINCT FROM t.conv_id AND p.parent = t.pos),
said AS (SELECT conv_id, pos, string_agg(raw, chr(10) ORDER BY i) AS own FROM levels WHERE level = 0 GROUP BY ALL),
bodies AS (SELECT m.conv_id, turn, role, m.pos, trim(coalesce(s.own, ''), ' ' || chr(9) || chr(10) || chr(13)) AS body FROM m LEFT JOIN said s ON m.conv_id IS NOT DISTINCT FROM s.conv_id AND m.pos = s.pos)
SELECT b.conv_id, b.turn, b.role, b.pos::BIGINT AS position, p.parent::BIGINT AS reply_to, t.root::BIGINT AS thread_root, t.depth::BIGINT AS depth,
       coalesce(a.n_quoted, 0)::BIGINT AS n_quoted, coalesce(a.n_linked, 0)::BIGINT AS n_linked, a.quotes_conv, b.body
FROM bodies b JOIN parents p ON b.conv_id IS NOT DISTINCT FROM p.conv_id AND b.pos = p.pos JOIN tree t ON b.conv_id IS NOT DISTINCT FROM t.conv_id AND b.pos = t.pos
LEFT JOIN about a ON b.conv_id IS NOT DISTINCT FROM a.conv_id AND b.pos = a.pos"""
