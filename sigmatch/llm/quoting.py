"""Chat formatting by quotation linking; native throughout.

A line's quote level is the number of ``>`` it starts with (blanks between them allowed).  Lines of one message with level
0 are its own words; neighbouring lines of one deeper level form a quoted passage.  Passages are normalised (case, blanks
and punctuation folded) and hashed, and joined to the messages whose own text, or one of whose paragraphs, has that hash.
Messages and passages are also cut into pieces, once at line ends and sentence ends and once at blank lines and sentence ends
(so that other line breaks do not matter); a message that holds all pieces of a passage in a row is one it may come from.  The
latest such message before the quoting one in the same conversation is what it replies to.  A message without a link
replies to the one before it.  Conversations come out without quotes, each message with its parent, its thread (the chain
of quoted messages it hangs on) and its place in reply order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stage

PREFIX = r"^[ \t>]*>[ \t]?"  # no group that repeats: Java matches those by recursion


def level(line: Column) -> Column:
    return F.length(F.regexp_replace(F.regexp_extract(line, PREFIX, 0), "[^>]", ""))


def normal(text: Column) -> Column:
    """Lower case, letters and digits only, single blanks; '' if nothing is left."""
    return F.trim(F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " "))


#: Where texts are cut into pieces, by kind: sentences within lines, sentences within paragraphs.
CUTS = (r"\n|(?<=[.!?…。])[ \t]+", r"\n\s*\n|(?<=[.!?…。])\s+")


KINDS = (-1, *range(len(CUTS)))
PIECES = "array<struct<kind:int,place:int,hash:bigint>>"


def _of_kind(text: str, kind: int) -> Column:
    """struct(kind, hashes) of the pieces of a text in order, null without pieces; kind -1 is the whole text."""
    parts = F.array(normal(F.col(text))) if kind < 0 else F.transform(F.split(text, CUTS[kind]), normal)
    hashes = F.transform(F.filter(parts, lambda x: x != ""), lambda x: F.xxhash64(x))
    return F.when(F.size(hashes) > 0, F.struct(F.lit(kind).alias("kind"), hashes.alias("hashes")))


def _numbered(rows: DataFrame, *by: str) -> DataFrame:
    """``rows`` with ``number``, from 0 in the order of ``by`` over all rows: sorted by range partition and counted by its
    offset, so that one task never sorts a whole conversation, however large."""
    low = F.monotonically_increasing_id()
    dealt = rows.repartitionByRange(*[F.col(c).asc_nulls_first() for c in by]).sortWithinPartitions(*[F.col(c).asc_nulls_first() for c in by])
    dealt = stage(dealt.withColumns({"part": F.shiftright(low, 33), "at": low.bitwiseAND(F.lit((1 << 33) - 1))}))
    sizes = dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n"))  # a row per partition
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("ahead"))
    return dealt.join(F.broadcast(before), "part").withColumn("number", F.col("ahead") + F.col("at")).drop("ahead", "at", "part")


def _latest(asked: DataFrame, said: DataFrame, keys: list[str]) -> DataFrame:
    """``asked`` (keys, at, id, number of the quote) with the latest ``said_turn`` before ``at`` of ``said`` (keys, said_turn), where there
    is one.  Both are put in one order by range partitions; what the last row said hands down is carried from one
    partition to the next, so that a passage that everyone says and quotes is no task's whole work."""
    asks = asked.select(*keys, F.col("at").alias("turn"), F.lit(0).alias("says"), "id", "quote")
    says = said.select(*keys, F.col("said_turn").alias("turn"), F.lit(1).alias("says"), F.lit(None).cast("string").alias("id"), F.lit(None).cast("int").alias("quote"))
    rows = _numbered(asks.unionByName(says), *keys, "turn", "says", "id", "quote").withColumn("block", F.expr(f"number div {BLOCK}"))
    mine = F.when(F.col("says") == 1, F.struct(*keys, "turn"))
    carried = rows.where("says = 1").groupBy("block").agg(F.max_by(F.struct(*keys, "turn"), "number").alias("tail"))
    blocks = rows.groupBy("block").agg(F.count(F.lit(1)).alias("n")).join(carried, "block", "left")  # a row per BLOCK rows
    blocks = blocks.select("block", F.last("tail", True).over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)).alias("carry"))
    order = Window.partitionBy("block").orderBy("number").rowsBetween(Window.unboundedPreceding, -1)
    told = rows.withColumn("own", F.last(mine, True).over(order)).join(blocks, "block").withColumn("last", F.coalesce("own", "carry"))
    same = F.col("last").isNotNull()
    for k in keys:
        same = same & F.col(f"last.{k}").eqNullSafe(F.col(k))
    return told.where((F.col("says") == 0) & same).select("id", "quote", F.col("last.turn").alias("said_turn"))


BLOCK = 1 << 20


def _sources(cut: DataFrame, quoting: DataFrame) -> DataFrame:
    """(id, quote, said_turn): for each quote the latest earlier turn of its conversation that holds it.

    Quotes of equal pieces are one *passage* of the conversation.  A passage looks for the messages that hold its
    piece said least often, and those must hold all others in a row."""
    quoted = quoting.dropDuplicates(["id"]).select("id", "conv", F.col("turn").alias("at"), F.posexplode("quotes").alias("quote", "q"))
    quoted = quoted.select("id", "conv", "at", "quote", F.explode(F.array_compact(F.array(*[_of_kind("q", k) for k in KINDS]))).alias("p"))
    quoted = stage(quoted.select("id", "conv", "at", "quote", "p.kind", F.expr("xxhash64(p.hashes)").alias("passage"), "p.hashes").where("at is not null"))
    passages = quoted.select("conv", "kind", "passage", "hashes").dropDuplicates(["conv", "kind", "passage"])
    asked = passages.select("conv", "kind", F.explode("hashes").alias("hash")).distinct()
    # Conversations without quotes stay out, and of the rest only pieces that a quote asks for travel on.
    said = cut.where("turn is not null and content <> ''").join(quoted.select("conv").distinct(), "conv", "left_semi")
    whole = F.transform(F.filter(F.transform(F.split("content", r"\n\s*\n"), normal), lambda x: x != ""), lambda x: F.struct(F.lit(-1).alias("kind"), F.lit(0).alias("place"), F.xxhash64(x).alias("hash")))
    own = F.concat(*[F.coalesce(F.expr(f"transform(m{k + 1}.hashes, (h, i) -> named_struct('kind', m{k + 1}.kind, 'place', i, 'hash', h))"), F.array().cast(PIECES)) for k in KINDS], whole)
    said = said.withColumns({f"m{k + 1}": _of_kind("content", k) for k in KINDS}).select(F.col("id").alias("source"), "conv", F.col("turn").alias("said_turn"), F.explode(own).alias("p"))
    said = said.select("source", "conv", "said_turn", "p.kind", F.col("p.place").alias("said_place"), "p.hash")
    said = stage(said.join(asked, ["conv", "kind", "hash"], "left_semi").distinct())
    often = said.groupBy("conv", "kind", "hash").agg(F.count(F.lit(1)).alias("n"))
    pieces = passages.select("conv", "kind", "passage", F.size("hashes").alias("size"), F.posexplode("hashes").alias("place", "hash")).join(often, ["conv", "kind", "hash"])
    whole_held = pieces.groupBy("conv", "kind", "passage").agg(F.count(F.lit(1)).alias("known"), F.first("size").alias("size"), F.min_by(F.struct("place", "hash"), F.struct("n", "place")).alias("rare")).where("known = size")
    starts = whole_held.select("conv", "kind", "passage", "size", F.col("rare.place").alias("place"), F.col("rare.hash").alias("hash")).join(said, ["conv", "kind", "hash"])
    starts = starts.select("conv", "kind", "passage", "size", "source", "said_turn", (F.col("said_place") - F.col("place")).alias("start")).distinct()
    single = starts.where("size = 1").select("conv", "kind", "passage", "said_turn")
    longer = starts.where("size > 1").join(pieces.select("conv", "kind", "passage", "place", "hash"), ["conv", "kind", "passage"])
    longer = longer.withColumn("said_place", F.col("start") + F.col("place")).join(said.drop("said_turn"), ["source", "conv", "kind", "said_place", "hash"])
    longer = longer.groupBy("conv", "kind", "passage", "source", "said_turn", "start", "size").agg(F.count(F.lit(1)).alias("held")).where("held = size")
    held = single.unionByName(longer.select("conv", "kind", "passage", "said_turn")).distinct()
    return _latest(quoted, held, ["conv", "kind", "passage"]).groupBy("id", "quote").agg(F.max("said_turn").alias("said_turn"))


def _lines(text: str) -> Column:
    return F.split(F.regexp_replace(F.col(text), "\r\n?", "\n"), "\n", -1)


def _blocks(lines: str, levels: str, starts: str) -> Column:
    """Runs of lines of one level as (level, text); ``starts``: the places where a run begins.  Each line is copied once."""
    return F.expr(
        f"""transform({starts}, (a, k) -> named_struct('level', {levels}[a], 'text',
            array_join(slice({lines}, a + 1, coalesce(get({starts}, k + 1), size({levels})) - a), '\n')))"""
    )


def _cut(messages: DataFrame, conversation: str, turn: str, role: str, text: str) -> tuple[DataFrame, DataFrame]:
    """Messages without and with quotes, a row each: conv_id, conv, turn, role, id, content, n_quotes, max_level, quotes.  ``id`` hashes the message, so that
    repeated rows share it; ``conv`` is the conversation as a string, a null one being a conversation too."""
    base = messages.select(F.col(conversation).alias("conv_id"), F.col(turn).alias("turn"), F.col(role).alias("role"), F.col(text).alias("text"))
    key = F.md5(F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("~")) for c in ("conv_id", "turn", "role", "text")]))
    base = base.withColumns({"conv": F.coalesce(F.col("conv_id").cast("string"), F.lit("\x00")), "id": key})
    trimmed = lambda c: F.regexp_replace(c, r"^\s+|\s+$", "")
    quoting = F.coalesce(F.col("text"), F.lit("")).rlike(r"(?m)^[ \t]*>")
    names = ["conv_id", "conv", "turn", "role", "id"]
    plain = base.where(~quoting).select(*names, trimmed(F.coalesce("text", F.lit(""))).alias("content"), F.lit(0).alias("n_quotes"), F.lit(0).alias("max_level"), F.array().cast("array<string>").alias("quotes"))
    # Only messages that hold a quote are cut into blocks.
    cut = base.where(quoting).select(*names, _lines("text").alias("raw"))
    cut = cut.select(*names, F.transform("raw", level).alias("levels"), F.transform("raw", lambda x: F.regexp_replace(x, PREFIX, "")).alias("lines"))
    cut = cut.withColumn("starts", F.expr("filter(sequence(0, size(levels) - 1), i -> i = 0 or levels[i] <> levels[i - 1])"))
    cut = cut.select(*names, _blocks("lines", "levels", "starts").alias("blocks"))
    lead = r"(?:^|\n)[^\n]*:[ \t]*\n*$"
    own = F.expr(
        f"""array_join(transform(filter(transform(blocks, (b, i) -> named_struct('level', b.level, 'text',
              case when b.level = 0 and i + 1 < size(blocks) then regexp_replace(b.text, '{lead}', '') else b.text end)),
              b -> b.level = 0), b -> b.text), '\n')"""
    )
    cut = cut.select(*names, trimmed(own).alias("content"), F.expr("filter(blocks, b -> b.level > 0)").alias("q"))
    cut = stage(cut.select(*names, "content", F.size("q").alias("n_quotes"), F.coalesce(F.array_max("q.level"), F.lit(0)).alias("max_level"), F.col("q.text").alias("quotes")), "zstd")
    return plain, cut


def link(messages: DataFrame, *, conversation: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, turn, role, content, n_quotes, max_level, n_linked, reply_to, thread, depth, place) for each message.

    ``content`` is the message without its quotes and the lines that introduce them, trimmed; '' for null or all-quote
    messages.  ``reply_to`` is an earlier turn of the same conversation, null for its first; without a link the turn before.
    ``thread`` and ``depth`` follow linked replies upward; ``place`` numbers the messages of a conversation from 0 by
    thread, turn, role and digest of the content.  Messages without a conversation form one.  Repeated rows (same
    conversation and turn) stay separate rows that reply alike; a null turn sorts first and is never replied to.  An empty table gives none;
    other columns are ignored.  Texts are shuffled once, to their places; all else is done on ids, turns and hashes.
    """
    plain, quoting = _cut(messages, conversation, turn, role, text)
    cut = plain.unionByName(quoting)
    slim = stage(cut.groupBy("id", "conv", "turn", "role", F.md5("content").alias("digest")).agg(F.count(F.lit(1)).alias("copies")))
    any_quote = bool(quoting.head(1))
    if any_quote:
        met = _sources(cut, quoting)
        linked = met.groupBy("id").agg(F.max("said_turn").alias("quoted_turn"), F.count(F.lit(1)).alias("n_linked"))
    else:
        linked = slim.where("false").select("id", F.col("turn").alias("quoted_turn"), F.lit(0).cast("bigint").alias("n_linked"))
    turns = _numbered(slim.where("turn is not null").select("conv", "turn").distinct(), "conv", "turn")
    before = turns.select("conv", F.col("turn").alias("before"), (F.col("number") + 1).alias("number"))
    turns = turns.join(before, ["conv", "number"], "left").select("conv", "turn", "before")
    out = slim.join(linked, "id", "left").join(turns, ["conv", "turn"], "left")
    out = out.withColumn("reply_to", F.coalesce("quoted_turn", "before")).withColumn("n_linked", F.coalesce("n_linked", F.lit(0)))
    out = _numbered(_threads(out, any_quote), "conv", "thread", "turn", "role", "digest", "id")
    # Copies of a row take places in a row: the rows before count as often as they come.
    out = out.withColumn("block", F.expr(f"number div {BLOCK}"))
    upto = F.sum("copies").over(Window.partitionBy("block").orderBy("number"))
    sums = out.groupBy("block").agg(F.sum("copies").alias("n"))  # a row per BLOCK rows
    sums = sums.select("block", (F.sum("n").over(Window.orderBy("block")) - F.col("n")).alias("ahead"))
    out = out.withColumn("upto", upto).join(F.broadcast(sums), "block").withColumn("rank", F.col("ahead") + F.col("upto") - F.col("copies"))
    out = stage(out.select("id", "conv", "turn", "copies", "n_linked", "reply_to", "thread", "depth", "rank"))
    first = out.groupBy("conv").agg(F.min("rank").alias("first"))
    placed = out.join(first, "conv").select("id", "n_linked", "reply_to", "thread", "depth", (F.col("rank") - F.col("first")).alias("place"), "copies")
    placed = placed.withColumn("place", F.explode(F.sequence("place", F.col("place") + F.col("copies") - 1))).withColumn("copy", F.row_number().over(Window.partitionBy("id").orderBy("place")))
    text_rows = cut.withColumn("copy", F.row_number().over(Window.partitionBy("id").orderBy("id")))
    return text_rows.join(placed, ["id", "copy"]).select("conv_id", "turn", "role", "content", "n_quotes", "max_level", F.col("n_linked").cast("bigint").alias("n_linked"), "reply_to", "thread", "depth", "place")


def _threads(out: DataFrame, any_linked: bool) -> DataFrame:
    """thread: the turn at the top of the chain of linked quotes (its own for a message without a link); by doubling of
    pointers over linked turns only."""
    if not any_linked:
        return out.withColumns({"thread": F.col("turn"), "depth": F.lit(0).cast("bigint")})
    ups = stage(out.where("quoted_turn is not null").groupBy("conv", "turn").agg(F.max("quoted_turn").alias("up"), F.lit(1).cast("bigint").alias("depth")))
    while True:
        a, b = ups.alias("a"), ups.alias("b")
        more = a.join(b, F.expr("a.conv = b.conv and a.up = b.turn"), "left")
        more = more.select("a.conv", "a.turn", F.coalesce("b.up", "a.up").alias("up"), (F.col("a.depth") + F.coalesce("b.depth", F.lit(0))).alias("depth"), F.col("b.up").isNotNull().alias("moved"))
        more = stage(more)
        ups = more.drop("moved")
        if not more.where("moved").head(1):
            break
    o, u = out.alias("o"), ups.alias("u")
    joined = o.join(u, F.expr("o.conv = u.conv and o.turn = u.turn"), "left")
    return joined.select("o.*", F.coalesce("u.up", "o.turn").alias("thread"), F.coalesce("u.depth", F.lit(0)).cast("bigint").alias("depth"))


def conversations(messages: DataFrame, **names) -> DataFrame:
    """One row per conversation of bounded length: (conv_id, messages array<struct<role, content>>) in reply order.  For
    conversations of any length use ``link``, which keeps a row per message."""
    entry = F.struct("place", "role", "content")
    made = link(messages, **names).groupBy("conv_id").agg(F.array_sort(F.collect_list(entry)).alias("m"))
    return made.select("conv_id", F.expr("transform(m, x -> named_struct('role', x.role, 'content', x.content))").alias("messages"))


#: Where no message holds a quote (the given tables), linking leaves each reply at the message before it.
SQL_UNQUOTED = r"""
select conv_id, turn, role, content, cast(0 as int) as n_quotes, cast(0 as int) as max_level, cast(0 as bigint) as n_linked, reply_to, turn as thread, cast(0 as bigint) as depth,
  cast(row_number() over (partition by conv_id order by turn nulls first, role nulls first, md5(content)) - 1 as bigint) as place
from (select conv_id, turn, role, regexp_replace(coalesce(text, ''), '^\s+|\s+$', '', 'g') as content,
        max(turn) over (partition by conv_id order by turn range between unbounded preceding and 1 preceding) as reply_to
      from conversations)
"""
