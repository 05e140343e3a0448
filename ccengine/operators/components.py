"""The distributed method: local forests, owners, rounds of messages, and local labels at the end."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.functions.color import color
from ccengine.kernel.buf import ENDS, Options, Rows, Work, final_labels, forest_edges, owner_work, tree_of_rows
from ccengine.plans.checkpoints import cut, cut_observed, fixed_plans, forget
from ccengine.plans.conf import CCConf
from ccengine.plans.rounds import RoundStore
from ccengine.sources.model import canonical_edges

FOREST = "u bigint, v bigint, xu int, xv int"
ROUND = "kind tinyint, pid int, u bigint, v bigint, xu int, xv int, dest int, stats map<string,bigint>"
STATE, MESSAGE, COUNTER, ARCHIVE = 1, 2, 3, 4
#: Edges as they come: ids of 64 bits, colors of 32.
EDGE = (np.int64, np.int64, np.int32, np.int32)
#: Rows that a task gives back at once.
OUT_ROWS = 1 << 16
#: Layers of archives that are looked up one after the other; the upper ones are folded into one beyond.
MOST_LAYERS = 4


@dataclass
class CCResult:
    """components(vertex, component); metrics has a row for each owner and round."""

    components: DataFrame
    metrics: DataFrame
    rounds: int
    rho: int


def _columns(batch: pa.Table | pa.RecordBatch, *names: str) -> list[np.ndarray]:
    return [np.asarray(batch.column(name).to_numpy(zero_copy_only=False) if isinstance(batch, pa.RecordBatch) else batch.column(name).to_numpy()) for name in names]


def colored(edges: DataFrame, conf: CCConf, rho: int) -> DataFrame:
    return edges.select("u", "v", color(conf.color, F.col("u"), rho).alias("xu"), color(conf.color, F.col("v"), rho).alias("xv"))


def local_forest(edges: DataFrame, conf: CCConf) -> DataFrame:
    """Shrink each chunk of each input partition to a forest of the same connectivity, before anything is shuffled.

    edges has u, v, xu, xv. A chunk is at least one Arrow batch and closes at
    chunk_rows edges; its forest is passed on and forgotten at once.
    """
    if conf.pre_reduce == "none":
        return edges
    balance = conf.pre_reduce == "buf" and conf.rebalance != "never"
    kernel, limit = conf.kernel, conf.chunk_rows

    def reduce(held: Rows) -> Iterator[pa.RecordBatch]:
        forest = forest_edges(tree_of_rows(held.take(), kernel, balance))
        for start in range(0, forest[0].size, OUT_ROWS):
            yield pa.RecordBatch.from_arrays([pa.array(x[start : start + OUT_ROWS]) for x in forest], names=list(ENDS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = Rows(ENDS, EDGE)
        for batch in batches:
            for start in range(0, batch.num_rows, limit):
                held.add(*_columns(batch.slice(start, limit), *ENDS))
                if held.n >= limit:
                    yield from reduce(held)
        if held.n:
            yield from reduce(held)

    return edges.mapInArrow(run, FOREST)


def route(forest: DataFrame, rho: int) -> DataFrame:
    """Each edge to the owners of its ends: two rows, or one where both have the same owner."""
    owners = F.array_distinct(F.array("xu", "xv"))
    return forest.select(F.explode(owners).alias("pid"), "u", "v", "xu", "xv").repartitionById(rho, "pid")


def _emit(pid: int, work: Work, archive: str | None, layer_rows: int | None = None) -> Iterator[pa.RecordBatch]:
    """What an owner has to say, a batch at a time: its pointers, its messages, its counters, and what it archives.

    After the first work that is a row for each vertex of the owner: the local
    root that it hangs under from then on ("lead"), or itself ("own"). Later, with
    layer_rows, it is the former local roots that have come under another one, if
    they are more than that and than what is left. Pointers that the archive
    tells needn't be held.
    """
    def rows(kind: int, u, v, xu, xv, dest, stats=None) -> pa.RecordBatch:
        n, of = len(u), pa.map_(pa.string(), pa.int64())
        return pa.RecordBatch.from_arrays([
            pa.array(np.full(n, kind, np.int8)), pa.array(np.full(n, pid, np.int32)), pa.array(u, pa.int64()), pa.array(v, pa.int64()),
            pa.array(xu, pa.int32()), pa.array(xv, pa.int32()), pa.array(dest, pa.int32()), pa.array(stats, of) if stats else pa.nulls(n, of),
        ], names=["kind", "pid", "u", "v", "xu", "xv", "dest", "stats"])

    needed, under = work.keep & work.moved, work.inner & ~work.lead
    layer = layer_rows is not None and np.count_nonzero(under) > max(layer_rows, np.count_nonzero(needed & ~under))
    if archive == "lead" or layer:
        needed &= ~under
    at = np.flatnonzero(needed)
    for start in range(0, at.size, OUT_ROWS):
        told = work.pointers(at[start : start + OUT_ROWS])
        yield rows(STATE, *told, np.full(told[0].size, pid))
    for start in range(0, work.msg.size, OUT_ROWS):
        yield rows(MESSAGE, *work.pointers(work.msg[start : start + OUT_ROWS]), work.to[start : start + OUT_ROWS])
    yield rows(COUNTER, [None], [None], [pid], [pid], [pid], [list(work.counters.items())])
    if archive or layer:
        at = np.flatnonzero(under if layer else work.inner)
        for start in range(0, at.size, OUT_ROWS):
            spot = at[start : start + OUT_ROWS]
            own, color = work.tree.ids[spot], work.tree.color[spot]
            yield rows(ARCHIVE, own, own if archive == "own" else work.tree.ids[work.tree.lead[spot]], color, color, color)


def _by_owner(batches: Iterator[pa.RecordBatch], opt: dict, archive: str | None, layer_rows: int | None = None) -> Iterator[pa.RecordBatch]:
    """The work of the owners whose rows a task gets (one, as route() and inboxes() deal them); rows are stored as they come.

    Without the columns kind and raw, all rows are messages as they were sent.
    """
    boxes: dict[int, dict[int, Rows]] = {}
    for batch in batches:
        names, pids = batch.schema.names, _columns(batch, "pid")[0]
        kind = _columns(batch, "kind")[0] if "kind" in names else np.full(pids.size, MESSAGE)
        for pid in np.unique(pids).tolist():
            if pid not in boxes:
                boxes[pid] = {STATE: Rows(ENDS, EDGE), MESSAGE: Rows((*ENDS, "raw"), (*EDGE, bool))}
            for k, held in boxes[pid].items():  # counters have no ends
                part = batch.filter(pa.array((pids == pid) & (kind == k)))
                columns = _columns(part, *(name for name in held.held if name in names))
                held.add(*columns, *(np.ones(part.num_rows, bool) for _ in range(len(held.held) - len(columns))))
    for pid in list(boxes):
        held = boxes.pop(pid)
        yield from _emit(pid, owner_work(pid, held[STATE].take(), held[MESSAGE].take(), Options(**opt)), archive, layer_rows)


def _options(conf: CCConf, first: bool = False) -> dict:
    balance = conf.rebalance == "every" or (first and conf.rebalance == "initial")
    return {"kernel": conf.kernel, "balance": balance, "exclude": conf.exclude_unchanged, "discard": conf.discard_outer, "resend": conf.resend, "change": conf.change}


def first_round(inbox: DataFrame, conf: CCConf) -> DataFrame:
    """The first work of each owner: no pointers held yet."""
    opt = _options(conf, True)
    archive = "lead" if conf.rebalance == "every" else "own"
    return inbox.mapInArrow(lambda batches: _by_owner(batches, opt, archive), ROUND)


def archive_of(out: DataFrame, rho: int) -> DataFrame:
    """(pid, v, a): v hangs under a, both in the hands of pid; in place and in order for the lookups of all rounds."""
    return out.where(F.col("kind") == ARCHIVE).select("pid", F.col("u").alias("v"), F.col("v").alias("a")).repartitionById(rho, "pid").sortWithinPartitions("pid", "v")


def inboxes(out: DataFrame, layers: list[DataFrame], rho: int) -> DataFrame:
    """Pointers and messages by owner, with the archived ends of edges replaced by their local roots, layer by layer.

    Only these rows move; the layers are looked up in place.
    """
    got = out.where(F.col("kind") != ARCHIVE).select(F.col("dest").alias("pid"), "kind", "u", "v", "xu", "xv").repartitionById(rho, "pid")
    got = got.withColumn("raw", F.lit(True))
    for layer in layers:
        for end in ("u", "v"):
            got = got.join(layer.select("pid", F.col("v").alias(end), F.col("a").alias("to")), ["pid", end], "left")
            same = F.col("to").isNull() | (F.col("to") == F.col(end))
            got = got.withColumns({end: F.coalesce("to", end), "raw": F.col("raw") & same}).drop("to")
    return got


def folded(layers: list[DataFrame], rho: int) -> DataFrame:
    """The layers above the first as one: each vertex with the last local root that it has come under."""
    one = layers[0]
    for layer in layers[1:]:
        above = layer.select("pid", F.col("v").alias("a"), F.col("a").alias("to"))
        one = one.join(above, ["pid", "a"], "left").select("pid", "v", F.coalesce("to", "a").alias("a")).unionByName(layer)
    return cut(one.repartitionById(rho, "pid").sortWithinPartitions("pid", "v"))


def round_step(inbox: DataFrame, conf: CCConf) -> DataFrame:
    """One round of every owner."""
    opt = _options(conf)
    layer_rows = conf.layer_rows if conf.rebalance == "every" else None
    return inbox.mapInArrow(lambda batches: _by_owner(batches, opt, None, layer_rows), ROUND)


def compress(layers: list[DataFrame], out: DataFrame, rho: int) -> DataFrame:
    """vertex -> local root -> root, inside each owner; what is above the first layer, little as it is, moves."""

    def run(key, table):
        v, p = _columns(table, "u", "v")
        return pa.table({"pid": np.full(v.size, key[0].as_py(), np.int32), "a": v, "root": final_labels(v, p)})

    archive = layers[0]
    pointers = out.where(F.col("kind") == STATE).select("pid", "u", "v")
    for layer in layers[1:]:
        pointers = pointers.unionByName(layer.select("pid", F.col("v").alias("u"), F.col("a").alias("v")))
    held = pointers.groupBy("pid").applyInArrow(run, "pid int, a bigint, root bigint").repartitionById(rho, "pid")
    return archive.join(held.hint("shuffle_hash"), ["pid", "a"], "left").select(F.col("v").alias("vertex"), F.coalesce("root", "a").alias("component"))


def _counts() -> dict:
    total = lambda name: F.coalesce(F.sum(F.col("stats")[name]), F.lit(0))
    return {"changed": total("changed"), "sent": total("sent"), "moved": total("moved"), "archived": F.count(F.when(F.col("kind") == ARCHIVE, 1))}


def counters_of(out: DataFrame, number: int) -> DataFrame:
    names = ("sent", "received", "changed", "outer_edges", "inner_rows", "children", "began_ms", "busy_ms", "find_ms", "balance_ms", "pick_ms", "peak_bytes")
    return out.where(F.col("kind") == COUNTER).select(F.lit(number).alias("round"), "pid", *(F.col("stats")[name].alias(name) for name in names))


def _settled(conf: CCConf, seen: dict, out: DataFrame, last: DataFrame | None) -> bool:
    if conf.termination == "count":
        return seen["changed"] == 0
    if seen["moved"] or last is None:
        return False
    edges = lambda x: x.where(F.col("kind") == MESSAGE).select("pid", "u", "v", "dest")
    return edges(out).exceptAll(edges(last)).isEmpty() and edges(last).exceptAll(edges(out)).isEmpty()


def balanced_forest(clean: DataFrame, conf: CCConf) -> tuple[DataFrame, int]:
    """The chunks' forests, and the number of owners that they are balanced for.

    Without a given number, forests are made with one color and counted; then
    the forests of a task are merged and balanced for the owners chosen.
    """
    if conf.rho is not None:
        return local_forest(colored(clean, conf, conf.rho), conf), conf.rho
    forest, seen = cut_observed(local_forest(colored(clean, conf, 1), conf), rows=F.count(F.lit(1)))
    rho = conf.chosen_rho(seen["rows"])
    return (forest if rho == 1 else local_forest(colored(forest, conf, rho), conf)), rho


def connected_components(edges: DataFrame, vertices: DataFrame | None = None, conf: CCConf | None = None, store: RoundStore | None = None) -> CCResult:
    """Label every vertex with the smallest vertex of its component.

    edges: two integer columns, any direction, repeats and loops allowed; rows
    with a null end go by conf.nulls. vertices: optional first column with ids
    that may lack edges. An empty graph gives an empty result. store: where
    rounds are kept, so that another driver can go on after the last one.

    One job makes the local forests, hands them to the owners and does their
    first work; one puts the vertices that hang under local roots aside; each
    round is one job over what is left: local roots and messages. The driver
    sees only counters.
    """
    conf = conf or CCConf()
    spark = edges.sparkSession
    with fixed_plans(spark):
        told = store.resume(conf) if store else None
        if told:
            number, rho, kept, out, seen = told
            layers = [cut(layer.repartitionById(rho, "pid").sortWithinPartitions("pid", "v")) for layer in kept]
        else:
            forest, rho = balanced_forest(canonical_edges(edges, loops=True, nulls=conf.nulls), conf)
            number = 0
            out, seen = cut_observed(first_round(route(forest, rho), conf), **_counts())
            layers = [cut(archive_of(out, rho))]
            if store:
                store.layer(0, layers[0])
                store.keep(0, rho, conf, out, seen)
        balanced = conf.rebalance == "every"
        metrics, last = [counters_of(out, number)], None
        while not (seen["sent"] == 0 or (number and _settled(conf, seen, out, last))):
            number += 1
            if number > conf.max_rounds:
                raise RuntimeError(f"not settled after {conf.max_rounds} rounds")
            before, last = last, out
            out, seen = cut_observed(round_step(inboxes(last, layers if balanced else [], rho), conf), **_counts())
            if seen["archived"]:
                layers.append(cut(archive_of(out, rho)))
                if store:
                    store.layer(number, layers[-1])
                if len(layers) > MOST_LAYERS:
                    layers = [layers[0], folded(layers[1:], rho)]
            metrics.append(counters_of(out, number))
            if store:
                store.keep(number, rho, conf, out, seen)
                if before is not None:
                    forget(before)
        if rho == 1 and balanced:  # one owner's local roots are the roots
            labels = layers[0].select(F.col("v").alias("vertex"), F.col("a").alias("component"))
        else:
            labels = compress(layers, out, rho)
    if store:
        metrics = [store.counters()]
    counted = metrics[0]
    for part in metrics[1:]:
        counted = counted.unionByName(part)
    if vertices is not None:
        ids = vertices.select(F.col(vertices.columns[0]).cast("bigint").alias("vertex")).dropna().distinct()
        labels = labels.unionByName(ids.join(labels.select("vertex"), "vertex", "left_anti").select("vertex", F.col("vertex").alias("component")))
    return CCResult(labels, counted, number, rho)
