"""Preference formatting without Python: the shared turns of two conversations once, then two masked completions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut_lineage

#: How a turn is rendered.
OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"
#: Conversations of one first turn that are paired in one task call.
LOT_ROWS = 512


def conversations_as_turns(turns: DataFrame) -> DataFrame:
    """(conv_id, turns) with the (turn, role, text) of each conversation in order.

    Repeated rows count once; a turn number that comes with several texts keeps them all, in text order. Null
    turn numbers come first; null roles and texts read as empty. Rows without conv_id are left out. A conversation
    is gathered whole, as its rendering needs it whole.
    """
    rows = turns.where("conv_id IS NOT NULL").select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    gathered = F.array_distinct(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))))
    return rows.groupBy("conv_id").agg(gathered.alias("turns"))


def neighbours(conversations: DataFrame, lot_rows: int = LOT_ROWS) -> DataFrame:
    """Pairs (chosen, rejected) of conversations that begin with the same turn.

    Those that share the most turns (role and text) are paired first, then those left over by fewer turns, so a
    conversation meets one with which it shares as much as any pairing of its group allows; each is in one pair at most,
    and of a first turn one at most stays unpaired. A crowded prefix is dealt to lots of about ``lot_rows`` by a hash of
    the id, so no task takes a hot one; what a lot leaves over is paired with what other lots leave, by the same prefix.
    The longer last turn is chosen; of equal ones the smaller conv_id.
    """
    path = F.transform("turns", lambda t: F.xxhash64(t["role"], t["text"]))
    own = conversations.select("conv_id", path.alias("path"), F.char_length(F.element_at("turns", -1)["text"]).alias("last_chars"))
    left = cut_lineage(own)
    prefix = lambda k: F.xxhash64(F.slice("path", F.lit(1), k))
    shared = left.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda k: F.struct(k.alias("depth"), prefix(k).alias("prefix")))).alias("x")).select("x.*")
    depths = shared.groupBy("depth", "prefix").agg(F.count("*").alias("n")).where("n > 1").select("depth").distinct().collect()
    found = []
    for depth in sorted((r["depth"] for r in depths), reverse=True):
        while True:
            pairs, left, lots = _paired(left, depth, prefix(F.lit(depth)), lot_rows)
            found.append(pairs)
            if lots <= 1:
                break
    out = left.select(F.col("conv_id").alias("chosen_id"), F.col("conv_id").alias("rejected_id")).limit(0)
    for pairs in found:
        out = out.unionByName(pairs)
    return out


def _paired(left: DataFrame, depth: int, prefix: Column, lot_rows: int) -> tuple[DataFrame, DataFrame, int]:
    """One round over the conversations of one prefix of ``depth`` turns: pairs, what is left over, and the most lots of a prefix."""
    rows = left.withColumn("prefix", F.when(F.size("path") >= depth, prefix))
    crowded = rows.where("prefix IS NOT NULL").groupBy("prefix").agg(F.count("*").alias("n")).where("n > 1").select("prefix", F.ceil(F.col("n") / F.lit(lot_rows)).alias("lots"))
    dealt = rows.join(crowded, "prefix", "left").withColumn("lot", F.when(F.col("lots") > 1, F.pmod(F.xxhash64("conv_id"), "lots")).otherwise(F.lit(0)))
    # dealt out by both, or the window would take the join's dealing by the prefix alone
    window = Window.partitionBy("prefix", "lot").orderBy("path", "conv_id")
    placed = dealt.where("lots IS NOT NULL").repartition("prefix", "lot").select("path", "conv_id", "last_chars", "lots", F.row_number().over(window).alias("k"), F.lead("conv_id").over(window).alias("other"), F.lead("last_chars").over(window).alias("other_chars"))
    placed = cut_lineage(placed)
    pairs = placed.where("k % 2 = 1 AND other IS NOT NULL")
    better = (F.col("last_chars") > F.col("other_chars")) | ((F.col("last_chars") == F.col("other_chars")) & (F.col("conv_id") < F.col("other")))
    pairs = pairs.select(F.when(better, F.col("conv_id")).otherwise(F.col("other")).alias("chosen_id"), F.when(better, F.col("other")).otherwise(F.col("conv_id")).alias("rejected_id"))
    alone = placed.where("k % 2 = 1 AND other IS NULL").select("conv_id", "path", "last_chars")
    rest = cut_lineage(dealt.where("lots IS NULL").select("conv_id", "path", "last_chars").unionByName(alone))
    return pairs, rest, placed.agg(F.max("lots")).first()[0] or 0


def _rendered(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(OPEN), t["role"], F.lit(MIDDLE), t["text"], F.lit(CLOSE))), "")


def _mask(turns: Column) -> Column:
    """Spans (start, end exclusive) of a rendered completion that are trained on: assistants' texts with their end marks."""
    head = lambda t: F.char_length(t["role"]) + len(OPEN) + len(MIDDLE)
    size = lambda t: head(t) + F.char_length(t["text"]) + len(CLOSE)
    ends = F.transform(turns, lambda t, i: F.aggregate(F.slice(turns, F.lit(1), i + 1), F.lit(0), lambda a, x: a + size(x)))
    spans = F.transform(turns, lambda t, i: F.struct(F.get(ends, i).alias("end"), (F.get(ends, i) - size(t) + head(t)).alias("start"), t["role"].alias("role")))
    return F.transform(F.filter(spans, lambda s: s["role"] == "assistant"), lambda s: F.struct(s["start"].cast("long").alias("start"), s["end"].cast("long").alias("end")))


def format_preferences(pairs: DataFrame) -> DataFrame:
    """``pairs`` has chosen_id, chosen, rejected_id, rejected: turns as arrays of (turn, role, text).

    The longest common prefix of turns (equal role and text) is rendered once as the prompt; what follows in each is
    a completion with the spans that are trained on, the rest being masked. Equal conversations have
    the whole in the prompt and empty completions; two that differ at once have an empty prompt.
    """
    a, b = F.col("chosen"), F.col("rejected")
    least = F.least(F.size(a), F.size(b))
    same = F.zip_with(F.slice(a, F.lit(1), least), F.slice(b, F.lit(1), least), lambda x, y: (x["role"] == y["role"]) & (x["text"] == y["text"]))
    shared = F.coalesce(F.nullif(F.array_position(same, False), F.lit(0)) - 1, least.cast("long")).cast("int")
    out = pairs.withColumn("n_shared", shared)
    rest = lambda t: F.slice(t, F.col("n_shared") + 1, F.greatest(F.size(t) - F.col("n_shared"), F.lit(0)))
    out = out.withColumns({"__a": rest(a), "__b": rest(b)})
    kind = [F.col("kind")] if "kind" in pairs.columns else []
    return out.select(
        *kind, "chosen_id", "rejected_id", F.col("n_shared").cast("long").alias("n_shared"),
        _rendered(F.slice(a, F.lit(1), F.col("n_shared"))).alias("prompt"),
        _rendered(F.col("__a")).alias("chosen_completion"), _mask(F.col("__a")).alias("chosen_trained"),
        _rendered(F.col("__b")).alias("rejected_completion"), _mask(F.col("__b")).alias("rejected_trained"),
    )


def borrowed(conversations: DataFrame, lot_rows: int = LOT_ROWS) -> DataFrame:
    """A pair of each conversation with an assistant's turn: up to its last reply, against the same with another's reply.

    The reply comes from the next conversation of a hashed lot (the first after the last), so a hot text
    lands nowhere in bulk. ``rejected_id`` is the conversation that lent it.
    """
    n = conversations.count()
    replies = F.filter("turns", lambda t: t["role"] == "assistant")
    last = F.greatest(F.array_position(F.reverse(F.transform("turns", lambda t: t["role"] == "assistant")), True) - 1, F.lit(0))
    own = conversations.where(F.exists("turns", lambda t: t["role"] == "assistant")).select(
        "conv_id", F.slice("turns", F.lit(1), (F.size("turns") - last).cast("int")).alias("chosen"), F.element_at(replies, -1)["text"].alias("reply"),
        F.pmod(F.xxhash64("conv_id", F.lit(5)), F.lit(max(1, -(-n // lot_rows)))).alias("lot"),
    )
    order = Window.partitionBy("lot").orderBy("conv_id")
    other = F.struct("conv_id", "reply")
    lent = F.coalesce(F.lead(other).over(order), F.first(other).over(order)).alias("lent")
    end = F.element_at("chosen", -1)
    swapped = F.struct(end["turn"].alias("turn"), end["role"].alias("role"), F.col("lent")["reply"].alias("text"))
    rejected = F.concat(F.slice("chosen", F.lit(1), F.size("chosen") - 1), F.array(swapped))
    rows = own.select("conv_id", "chosen", lent)
    return rows.select(F.col("conv_id").alias("chosen_id"), "chosen", F.col("lent")["conv_id"].alias("rejected_id"), rejected.alias("rejected"))


def preference_pairs(turns: DataFrame, lot_rows: int = LOT_ROWS) -> DataFrame:
    """Pair the conversations of a table of turns and format them.

    Conversations that share their first turn are paired as they are (``neighbours``), the others get a reply
    from elsewhere as the rejected one (``borrowed``); ``kind`` tells which. Conversations left over that
    have no assistant's turn give no pair.
    """
    whole = conversations_as_turns(turns)
    pairs = cut_lineage(neighbours(whole, lot_rows))
    sides = F.inline(F.array(F.struct(F.col("chosen_id").alias("conv_id"), F.lit(True).alias("is_chosen")), F.struct(F.col("rejected_id").alias("conv_id"), F.lit(False).alias("is_chosen"))))
    placed = whole.join(pairs.select("chosen_id", "rejected_id", sides), "conv_id")
    side = lambda chosen: F.max(F.when(F.col("is_chosen") == chosen, F.col("turns")))
    both = placed.groupBy("chosen_id", "rejected_id").agg(side(True).alias("chosen"), side(False).alias("rejected"))
    taken = pairs.select(F.inline(F.array(F.struct(F.col("chosen_id").alias("conv_id")), F.struct(F.col("rejected_id").alias("conv_id")))))
    rest = borrowed(whole.join(taken, "conv_id", "left_anti"), lot_rows)
    kinds = both.withColumn("kind", F.lit("shared")).unionByName(rest.withColumn("kind", F.lit("borrowed")))
    return format_preferences(kinds)
