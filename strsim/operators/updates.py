"""Batches of updates: netting, signed tokens, journals, and lazy propagation of their effect on idfs.

An index stays valid while no idf is off by more than a factor rho. A batch is applied by adding and
removing list entries with the idfs as they stand; then only tokens whose idf left the band get their
current one, and only strings that hold such a token get a new length.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import deviation
from ..functions.text import Tokenizer, token_set
from . import scan
from .search import Index
from .stats import IDF_FORMS


LOG = {"seq": "bigint", "op": "string", "sid": "bigint", "old_s": "string", "new_s": "string"}
OPS = ("insert", "delete", "modify")


def update_log(df: DataFrame) -> DataFrame:
    """df as an update log, refused if a column is missing or of another type; further columns go."""
    kinds = dict(df.dtypes)
    wrong = [c for c, kind in LOG.items() if kinds.get(c) not in ((kind, "int") if kind == "bigint" else (kind,))]
    if wrong:
        raise ValueError(f"an update log needs {', '.join(f'{c} {LOG[c]}' for c in wrong)}")
    return df.select(*[F.col(c).cast(kind).alias(c) for c, kind in LOG.items()])


def expand_modifications(log: DataFrame) -> DataFrame:
    """(seq, op, sid, s): a modification as a deletion and an insertion."""
    parts = F.array(F.struct(F.lit("delete").alias("op"), F.col("old_s").alias("s")), F.struct(F.lit("insert").alias("op"), F.col("new_s").alias("s")))
    return log.select("seq", "sid", F.explode(F.filter(parts, lambda p: p["s"].isNotNull())).alias("p")).select("seq", "p.op", "sid", "p.s")


def net_effect(log: DataFrame) -> DataFrame:
    """(sid, old_s, new_s): what is left of a batch when each id's updates are taken in order; no-ops go."""
    first, last = F.min_by(F.struct("old_s"), "seq")["old_s"], F.max_by(F.struct("new_s"), "seq")["new_s"]
    out = log.groupBy("sid").agg(first.alias("old_s"), last.alias("new_s"))
    return out.where(~F.col("old_s").eqNullSafe(F.col("new_s")))


def invalid_updates(log: DataFrame, coll: DataFrame) -> DataFrame:
    """Rows of the log that do not fit: insertions of a live id, deletions or changes of an absent or different string."""
    before = F.lag(F.struct("new_s")).over(Window.partitionBy("sid").orderBy("seq"))["new_s"]
    first = F.row_number().over(Window.partitionBy("sid").orderBy("seq")) == 1
    met = log.withColumns({"_first": first, "_prev": before}).join(coll.select("sid", F.col("s").alias("_s")), "sid", "left")
    live = F.when(F.col("_first"), F.col("_s")).otherwise(F.col("_prev"))
    return met.where(~live.eqNullSafe(F.col("old_s"))).select(*log.columns)


def signed_tokens(net: DataFrame, tokenize: Tokenizer) -> DataFrame:
    """(sid, t, sign): list entries that go (-1) and come (1)."""
    side = lambda c, sign: net.where(F.col(c).isNotNull()).select("sid", F.explode(token_set(tokenize(F.col(c)))).alias("t"), F.lit(sign).alias("sign"))
    return side("old_s", -1).unionByName(side("new_s", 1))


def journal_counts(signed: DataFrame) -> DataFrame:
    """(t, n_plus, n_minus)."""
    return signed.groupBy("t").agg(F.count_if(F.col("sign") > 0).alias("n_plus"), F.count_if(F.col("sign") < 0).alias("n_minus"))


def merge_df(idf: DataFrame, signed: DataFrame) -> DataFrame:
    """(t, df_old, df_new, idf_p): frequencies before and after; idf_p is null for new tokens."""
    change = signed.groupBy("t").agg(F.sum("sign").alias("d"))
    old = idf.select("t", F.col("df").alias("df_old"), F.col("idf").alias("idf_p"))
    met = old.join(change, "t", "full_outer")
    return met.select("t", F.coalesce("df_old", F.lit(0)).alias("df_old"), (F.coalesce("df_old", F.lit(0)) + F.coalesce("d", F.lit(0))).alias("df_new"), "idf_p")


def judged(merged: DataFrame, n: int | Column, rho: float, form: str = "log1p", n_old: int | None = None, relax: str = "both") -> DataFrame:
    """(t, df, idf, idf_now, idf_old, moved, new, changed) of the tokens that are still held.

    relax: both; n (df stays exact, only the collection's size may be stale); df (its size stays exact). Under the latter two
    idfs change that are within the band: changed tells of all whose strings need new lengths. merged may give new tokens
    the idf of their arrival, which is then tested like others.
    """
    now = IDF_FORMS[form](F.lit(n) if not isinstance(n, Column) else n, F.col("df_new"))
    if relax == "n":
        held = IDF_FORMS[form](F.lit(n_old), F.col("df_new"))
    elif relax == "df":
        held = IDF_FORMS[form](F.lit(n) if not isinstance(n, Column) else n, F.greatest("df_old", F.lit(1)))
    else:
        held = F.col("idf_p")
    at_arrival = F.col("arrival") if "arrival" in merged.columns else F.lit(None).cast("double")
    out = merged.where("df_new > 0").withColumn("idf_now", now).withColumn("held", F.when(F.col("idf_p").isNotNull(), held).otherwise(at_arrival))
    moved = F.coalesce(deviation(F.col("held"), F.col("idf_now")) > rho + 1e-12, F.lit(False))
    out = out.withColumns({"moved": moved, "new": F.col("idf_p").isNull()})
    out = out.withColumn("idf", F.when(F.col("moved"), F.col("idf_now")).otherwise(F.coalesce("held", "idf_now")))
    changed = F.coalesce(F.abs(F.col("idf") - F.col("idf_p")) > 1e-12, F.lit(False)) | (F.col("new") & F.col("moved"))
    return out.select("t", F.col("df_new").alias("df"), "idf", "idf_now", F.col("idf_p").alias("idf_old"), "moved", "new", changed.alias("changed"))


@dataclass(frozen=True)
class Propagation:
    """What a batch does: the index after it, and the parts its counters come from."""

    index: Index
    signed: DataFrame
    affected: DataFrame  # (sid) strings that hold a token whose idf was changed
    rewritten: DataFrame  # (sid, t) entries of these strings

    def counters(self) -> DataFrame:
        """One row (n_ops, n_moved, n_ids, n_lists, n_idf_updates)."""
        ops = self.signed.agg(F.count(F.lit(1)).alias("n_ops"))
        moved = self.index.idf.agg(F.count_if("moved").alias("n_moved"))
        rest = self.rewritten.agg(F.count_distinct("sid").alias("n_ids"), F.count_distinct("t").alias("n_lists"), F.count(F.lit(1)).alias("n_idf_updates"))
        return ops.crossJoin(moved).crossJoin(rest)  # one row each


#: Net updates up to which their ids are broadcast.
BROADCAST_UPDATES = 500_000


def apply_strings(coll: DataFrame, net: DataFrame, small: bool = False) -> DataFrame:
    kept = coll.join(F.broadcast(net.select("sid")) if small else net.select("sid"), "sid", "left_anti")
    return kept.unionByName(net.where("new_s is not null").select("sid", F.col("new_s").alias("s")))


def propagate(index: Index, log: DataFrame, rho: float, relax: str = "both", new_idf: str = "at_commit") -> Propagation:
    """Apply a batch lazily. rho = 1 refreshes every idf that changed at all.

    New tokens get their idf from the sizes after the batch (at_commit), or the one of their first arrival (at_arrival), when one string
    held them, until it leaves the band.

    Under L0 no length hangs on an idf: idfs are always current and no other string is affected.
    """
    log = update_log(log)
    net = net_effect(log)
    signed = signed_tokens(net, index.tokenize)
    delta, many = net.agg(F.count_if(F.col("new_s").isNotNull()) - F.count_if(F.col("old_s").isNotNull()), F.count(F.lit(1))).first()
    n, small = index.n + int(delta), many <= BROADCAST_UPDATES
    merged = merge_df(index.idf, signed)
    if new_idf == "at_arrival":
        merged = merged.join(new_token_idf_at_arrival(log, index).select("t", F.col("idf").alias("arrival")), "t", "left")
    elif new_idf != "at_commit":
        raise ValueError("new_idf must be at_commit or at_arrival")
    idf = judged(merged, n, rho, index.form, index.n, relax)
    if index.norm == "l0":
        idf = idf.withColumns({"idf": F.col("idf_now"), "moved": F.lit(False), "changed": F.lit(False)})
    idf = scan.local(idf)
    tokens = index.tokens.join(F.broadcast(net.select("sid")) if small else net.select("sid"), "sid", "left_anti").unionByName(signed.where("sign > 0").select("sid", "t"))
    after = Index(apply_strings(index.coll, net, small), tokens, idf, n, index.tokenize, index.norm, index.form)
    # a string counts once, however many changed tokens it holds
    affected = tokens.join(idf.where("changed").select("t"), "t", "left_semi").select("sid").distinct()
    return Propagation(after, signed, affected, tokens.join(affected, "sid", "left_semi"))


def sigma(idf: DataFrame) -> float:
    """The largest deviation left after a batch."""
    x = idf.agg(F.max(deviation(F.col("idf"), F.col("idf_now")))).first()[0]
    return float(x) if x is not None else 1.0


def batches_of(log: DataFrame, total: int, slices: int) -> DataFrame:
    """log with batch 0 .. slices - 1, equal shares by seq."""
    return log.withColumn("batch", F.expr(f"int((seq - 1) * {slices} div {max(total, 1)})"))


def propagate_batches(index: Index, log: DataFrame, slices: int, rho: float) -> DataFrame:
    """(batch_id, n_updates, n_ops, n_moved, n_ids, n_lists, n_idf_updates) for batches applied one after the other.

    No token's idf depends on another's, so each token's course over all batches is one fold over
    the sizes of the collection and its own changes: a single job, however many batches there are.
    """
    total = log.count()
    marked = batches_of(log, total, slices)
    nets = marked.groupBy("batch", "sid").agg(F.min_by(F.struct("old_s"), "seq")["old_s"].alias("old_s"), F.max_by(F.struct("new_s"), "seq")["new_s"].alias("new_s"))
    nets = nets.where(~F.col("old_s").eqNullSafe(F.col("new_s")))
    side = lambda c, sign: nets.where(F.col(c).isNotNull()).select("batch", "sid", F.explode(token_set(index.tokenize(F.col(c)))).alias("t"), F.lit(sign).alias("sign"))
    signed = side("old_s", -1).unionByName(side("new_s", 1))
    growth = {r.batch: r.d for r in nets.groupBy("batch").agg((F.count_if(F.col("new_s").isNotNull()) - F.count_if(F.col("old_s").isNotNull())).alias("d")).collect()}
    sizes, n = [], index.n
    for b in range(slices):  # one number a batch
        n += growth.get(b, 0)
        sizes.append(n)
    changes = signed.groupBy("t", "batch").agg(F.sum("sign").alias("d")).groupBy("t").agg(F.map_from_entries(F.collect_list(F.struct("batch", "d"))).alias("changes"))
    start = index.idf.select("t", "df", "idf").join(changes, "t", "full_outer")
    idf_now = lambda n_, df: F.log2(1 + n_ / df)
    if index.form != "log1p":
        raise ValueError("only the smoothed idf is supported here")
    numbers = F.array(*[F.struct(F.lit(b).alias("b"), F.lit(float(x)).alias("n")) for b, x in enumerate(sizes)])

    def step(state: Column, at: Column) -> Column:
        df = state["df"] + F.coalesce(F.element_at(F.col("changes"), at["b"]), F.lit(0))
        now = F.when(df > 0, idf_now(at["n"], df))
        dev = deviation(state["idf"], now)
        moved = F.coalesce(dev > rho + 1e-12, F.lit(False))
        held = F.when(df > 0, F.when(moved | state["idf"].isNull(), now).otherwise(state["idf"]))
        moves = F.when(moved, F.concat(state["moves"], F.array(at["b"]))).otherwise(state["moves"])
        return F.struct(df.cast("long").alias("df"), held.alias("idf"), moves.alias("moves"))

    zero = F.struct(F.coalesce("df", F.lit(0)).cast("long").alias("df"), F.col("idf").alias("idf"), F.array().cast("array<int>").alias("moves"))
    moved = start.select("t", F.aggregate(numbers, zero, step)["moves"].alias("moves")).select("t", F.explode("moves").alias("batch"))
    # when each string's tokens are in force: from the batch that brings them to the one before the batch that takes them
    went = nets.where("old_s is not null").select("sid", "batch")
    gone = went.groupBy("sid").agg(F.sort_array(F.collect_set("batch")).alias("ends"))
    came = signed.where("sign > 0").select("sid", "t", F.col("batch").alias("since")).unionByName(index.tokens.select("sid", "t", F.lit(-1).alias("since")))
    lives = came.join(gone, "sid", "left").select("sid", "t", "since", F.array_min(F.filter(F.coalesce("ends", F.array().cast("array<int>")), lambda e: e > F.col("since"))).alias("until"))
    in_force = (F.col("since") <= F.col("batch")) & (F.col("until").isNull() | (F.col("batch") < F.col("until")))
    affected = lives.join(moved, "t").where(in_force).select("batch", "sid").distinct()
    rewritten = lives.join(affected, "sid").where(in_force)
    per = rewritten.groupBy("batch").agg(F.count_distinct("sid").alias("n_ids"), F.count_distinct("t").alias("n_lists"), F.count(F.lit(1)).alias("n_idf_updates"))
    out = marked.groupBy("batch").agg(F.count(F.lit(1)).alias("n_updates"))
    for more in (signed.groupBy("batch").agg(F.count(F.lit(1)).alias("n_ops")), moved.groupBy("batch").agg(F.count(F.lit(1)).alias("n_moved")), per):
        out = out.join(more, "batch", "left")
    return out.select(F.col("batch").alias("batch_id"), *[F.coalesce(c, F.lit(0)).alias(c) for c in ("n_updates", "n_ops", "n_moved", "n_ids", "n_lists", "n_idf_updates")])


def running_size(log: DataFrame, n: int) -> DataFrame:
    """(seq, n): the collection's size after each update, by sums of blocks of updates and sums inside them."""
    sign = F.when(F.col("op") == "insert", 1).when(F.col("op") == "delete", -1).otherwise(0)
    df = log.select("seq", sign.alias("d"), F.expr("seq div 65536").alias("block"))
    blocks = df.groupBy("block").agg(F.sum("d").alias("bd"))
    starts = blocks.select("block", F.coalesce(F.sum("bd").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("start"))
    inside = F.sum("d").over(Window.partitionBy("block").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0))
    return df.withColumn("inside", inside).join(starts, "block").select("seq", (F.lit(n) + F.col("start") + F.col("inside")).alias("n"))


def new_token_idf_at_arrival(log: DataFrame, index: Index) -> DataFrame:
    """(t, seq, idf): idf of each new token by the size of the collection at its first arrival, its frequency then being 1."""
    arrived = log.where("new_s is not null").select("seq", F.explode(token_set(index.tokenize(F.col("new_s")))).alias("t"))
    first = arrived.join(index.idf.select("t"), "t", "left_anti").groupBy("t").agg(F.min("seq").alias("seq"))
    return first.join(running_size(log, index.n), "seq").select("t", "seq", F.log2(1 + F.col("n")).alias("idf"))


def staged(index: Index, log: DataFrame, budget: int) -> Index:
    """A baseline without guarantee: entries are updated, then idfs by falling deviation until `budget` entries are rewritten."""
    after = propagate(index, log, 1.0).index
    order = Window.orderBy(F.desc("dev"), "t").rowsBetween(Window.unboundedPreceding, 0)
    changed = after.idf.where("moved").select("t", "df", F.round(deviation(F.col("idf_old"), F.col("idf_now")), 9).alias("dev"))
    # the heaviest movers only: enough tokens to use the budget up
    chosen = changed.orderBy(F.desc("dev"), "t").limit(max(1, budget)).withColumn("spent", F.sum("df").over(order)).where(F.col("spent") <= budget).select("t", F.lit(True).alias("paid"))
    idf = after.idf.join(chosen, "t", "left")
    keep = F.when(F.col("new") | F.coalesce("paid", F.lit(False)), F.col("idf_now")).otherwise(F.coalesce("idf_old", "idf_now"))
    return Index(after.coll, after.tokens, idf.select("t", "df", keep.alias("idf"), "idf_now", "moved", "new"), after.n, after.tokenize, after.norm, after.form)
