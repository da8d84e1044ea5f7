"""Mixing sources to target weights, in DataFrame functions only.

Temperature mixing gives each source its share of all tokens raised to an
exponent from 0 (even) to 1 (as found), normalised.  The exponent is bisected to
the largest whose weights have the entropy asked for, or to the smallest whose
sources repeat no more than allowed.  Weights become whole token quotas.  A
source is cut into blocks of documents by hash; its quota takes whole passes
over the source, then blocks in a pseudo-random order, and of the block in which
it ends the documents in such an order, up to the quota.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql import Window

from focusmatch.runtime import materialise

#: Bisection steps in all, and how many one pass over the sources decides.
STEPS, AT_ONCE = 36, 6
#: Documents a block is meant to have, and the most blocks of a source.
BLOCK_DOCS, MOST_BLOCKS = 500, 65_536
#: Most sources whose plan is broadcast, and the parts that a source's rows are dealt into beyond that.
FEW_SOURCES, SALTS = 100_000, 64
#: Quotas are taken from weights rounded to so many places.
PLACES = 9


def word_count(text: Column) -> Column:
    """Tokens of a text as its ASCII white-space delimited words; null counts none."""
    return F.coalesce(F.size(F.filter(F.split(text, "[ \\t\\n\\x0B\\f\\r]+"), lambda w: w != "")), F.lit(0)).cast("long")


def source_shares(docs: DataFrame, source_col: str = "source", tokens_col: str = "n_tokens") -> DataFrame:
    """``source, docs, tokens, share`` of every source; a null source is one of its own."""
    one = docs.groupBy(F.col(source_col).alias("source")).agg(F.count("*").alias("docs"), F.sum(tokens_col).alias("tokens"))
    total = one.agg(F.sum("tokens").alias("total"))
    return one.crossJoin(F.broadcast(total)).select("source", "docs", "tokens", F.when(F.col("total") > 0, F.col("tokens") / F.col("total")).otherwise(0.0).alias("share"))  # one row


def weights(shares: DataFrame, exponent: float) -> DataFrame:
    """Add ``weight``: normalised powers of the shares; sources without tokens weigh nothing."""
    power = F.when(F.col("share") > 0, F.pow("share", F.lit(exponent))).otherwise(0.0)
    total = shares.agg(F.sum(power).alias("total"))
    return shares.crossJoin(F.broadcast(total)).withColumn("weight", F.round(power / F.col("total"), PLACES)).drop("total")  # one row


def find_exponent(shares: DataFrame, entropy: float | None = None, repeats: float | None = None, budget: float | None = 1.0) -> float:
    """Exponent by bisection.

    ``entropy``: largest exponent whose weights have at least this share of the
    entropy of even weights.  ``repeats``: smallest exponent at which no source is
    seen more than so many times, when ``budget`` times all tokens (None: enough for
    the source drawn least to be seen once) are drawn.  Both
    given: the larger of the two, as the limit on repeats must hold.  Each pass over the sources tries the
    63 exponents that the next six halvings might need, so six passes make 36.
    """
    found = []
    live = shares.where("share > 0")

    def bisect(holds, up: bool) -> float:
        low, high = 0.0, 1.0
        for _ in range(STEPS // AT_ONCE):
            grid = [low + (high - low) * k / 2**AT_ONCE for k in range(1, 2**AT_ONCE)]
            tried = live.select("share", F.explode(F.array(*map(F.lit, grid))).alias("t")).select("t", "share", F.pow("share", "t").alias("w"))
            sums = tried.groupBy("t").agg(
                F.sum("w").alias("z"), F.sum(F.col("w") * F.col("t") * F.log("share")).alias("wl"), F.max(F.col("w") / F.col("share")).alias("top"), F.min(F.col("w") / F.col("share")).alias("least"), F.count("*").alias("n")
            )
            fits = {r.t: holds(r) for r in sums.select("t", (F.log("z") - F.col("wl") / F.col("z")).alias("h"), F.log("n").alias("even"), (F.col("top") / F.col("z")).alias("seen"), (F.col("top") / F.col("least")).alias("spread")).collect()}
            width = 2**AT_ONCE
            a, b = 0, width
            for _ in range(AT_ONCE):
                mid = (a + b) // 2
                if fits.get(grid[mid - 1], True) == up:
                    a = mid
                else:
                    b = mid
            low, high = low + (high - low) * a / width, low + (high - low) * b / width
        return low if up else high

    if entropy is not None:
        found.append(bisect(lambda r: r.h >= entropy * r.even, True))
    if repeats is not None:
        found.append(bisect(lambda r: (r.spread if budget is None else r.seen * budget) <= repeats, False))
    return max(found) if found else 1.0


def _order(*parts) -> Column:
    """Pseudo-random key of a row, the same in every engine."""
    return F.md5(F.concat_ws("|", *[p if isinstance(p, Column) else F.lit(str(p)) for p in parts]))


def block_of(key: Column, blocks: Column) -> Column:
    return F.pmod(F.conv(F.substring(key, 1, 8), 16, 10).cast("long"), blocks)


def drawing_plan(docs: DataFrame, shares: DataFrame, budget_tokens: Column, seed: int = 0, id_col: str = "doc_id", source_col: str = "source", tokens_col: str = "n_tokens") -> DataFrame:
    """One row a source that settles every document: ``s, blocks, passes, end_turn, end_key``.

    The quota is ``passes`` whole passes, then all blocks before ``end_turn`` in the
    order of turns, then of that block all documents up to ``end_key``.
    """
    quota = F.floor(F.col("weight") * budget_tokens).cast("long")
    plan = shares.select(F.col("source").alias("s"), "docs", "tokens", F.when(F.col("tokens") > 0, quota).otherwise(0).alias("quota")).select(
        "s", F.greatest(F.lit(1), F.least(F.lit(MOST_BLOCKS), F.ceil(F.col("docs") / BLOCK_DOCS))).cast("long").alias("blocks"),
        F.when(F.col("tokens") > 0, F.expr("quota div tokens")).otherwise(0).cast("int").alias("passes"),
        F.when(F.col("tokens") > 0, F.expr("quota % tokens")).otherwise(0).alias("rest"),
    )
    plan = materialise(plan, "plan")
    rows = _keyed(docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), F.col(tokens_col).alias("n_tokens")), plan, "id", "source", seed)
    rows = materialise(rows.select("source", "block", "turn", "key", "n_tokens", "rest"), "keyed")
    blocks = rows.groupBy("source", "block").agg(F.sum("n_tokens").alias("n"), F.first("rest").alias("rest"), F.first("turn").alias("turn"))
    by_source = Window.partitionBy("source").orderBy("turn", "block").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # MOST_BLOCKS rows at most
    over = blocks.withColumn("upto", F.sum("n").over(by_source)).where("upto > rest")
    ends = over.groupBy("source").agg(F.min(F.struct("turn", "block", (F.col("rest") - F.col("upto") + F.col("n")).alias("room"))).alias("e"))
    ends = materialise(ends.select(F.col("source").alias("s"), F.col("e.turn").alias("end_turn"), F.col("e.block").alias("b"), F.col("e.room").alias("room")), "ends")
    in_block = Window.partitionBy("source").orderBy("key", "n_tokens").rangeBetween(Window.unboundedPreceding, Window.currentRow)  # one block a source
    last = rows.join(ends, F.col("source").eqNullSafe(F.col("s")) & (F.col("block") == F.col("b"))).withColumn("upto", F.sum("n_tokens").over(in_block))
    keys = last.where("upto <= room").groupBy(F.col("source").alias("s2")).agg(F.max("key").alias("end_key"))
    plan = plan.join(ends.select(F.col("s").alias("s1"), "end_turn"), F.col("s").eqNullSafe(F.col("s1")), "left").drop("s1")
    plan = plan.join(keys, F.col("s").eqNullSafe(F.col("s2")), "left").drop("s2", "rest")
    return materialise(plan, "plan")


def _keyed(rows: DataFrame, plan: DataFrame, id_col: str, source_col: str, seed: int) -> DataFrame:
    """Rows with their source's plan, their key, block and the block's turn.

    The plan has one row a source and is broadcast up to ``FEW_SOURCES`` of them, so rows
    stay where they are; beyond that a source's rows are dealt into ``SALTS`` parts, lest one task get a third of all.
    """
    rows = rows.withColumn("key", _order("d", F.coalesce(F.col(id_col).cast("string"), F.lit("")), seed))
    same = F.col(source_col).eqNullSafe(F.col("s"))
    if plan.count() <= FEW_SOURCES:
        rows = rows.join(F.broadcast(plan), same)
    else:
        salted = plan.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
        rows = rows.withColumn("own", F.pmod(F.xxhash64("key"), F.lit(SALTS))).join(salted, same & (F.col("own") == F.col("salt"))).drop("own", "salt")
    rows = rows.withColumn("block", block_of(F.col("key"), F.col("blocks")))
    return rows.withColumn("turn", _order("b", F.coalesce(F.col(source_col), F.lit("")), F.col("block").cast("string"), seed))


def draw(docs: DataFrame, plan: DataFrame, seed: int = 0, id_col: str = "doc_id", source_col: str = "source") -> DataFrame:
    """Add ``block``, ``turn`` and ``copies`` to every row of ``docs``; columns of these names are replaced.

    Blocks of a source come in the order of their turns, which permutes them; copies times tokens sum to the source's quota, short of at most a document.  A
    row's fate follows from its id and the plan's row for its source, so texts
    are not moved; repeated ids share it.
    """
    kept = docs.columns
    keyed = _keyed(docs.select(F.struct(*kept).alias("row"), F.col(id_col).alias("id"), F.col(source_col).alias("source")), plan, "id", "source", seed)
    extra = (F.col("turn") < F.col("end_turn")) | ((F.col("turn") == F.col("end_turn")) & (F.col("key") <= F.col("end_key")))
    copies = (F.col("passes") + F.coalesce(extra, F.lit(False)).cast("int")).alias("copies")
    new = ("block", "turn", "copies")
    return keyed.select("row", "block", "turn", copies).select(*[F.col("row").getField(c).alias(c) for c in kept if c not in new], *new)


def mixing_plan(docs: DataFrame, entropy: float | None = None, repeats: float | None = None, budget: float | None = 1.0, seed: int = 0, id_col: str = "doc_id", source_col: str = "source", tokens_col: str = "n_tokens") -> DataFrame:
    """Plan to draw ``budget`` times all tokens at the weights of the exponent found.

    ``budget`` None: as many tokens as let the source drawn least be seen once, so
    that no document is left out.
    """
    shares = materialise(source_shares(docs, source_col, tokens_col), "shares")
    weighted = weights(shares, find_exponent(shares, entropy, repeats, budget))
    total = shares.agg(F.sum("tokens")).first()[0] or 0
    if budget is None:
        least = weighted.where("share > 0").agg(F.min(F.col("weight") / F.col("share"))).first()[0] or 1.0
        amount = F.lit(float(total) / least) * (1 + 1e-6)
    else:
        amount = F.lit(float(int(total * budget)))
    return drawing_plan(docs, weighted, amount, seed, id_col, source_col, tokens_col)
