"""Measured comparisons: trait against trait, planned against stepwise, saved against recomputed, indexed against scanned."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..costs import Meter
from ..operators import derive, flat_map_rows, fold_groups
from ..plans import Pipeline, exhaustive_normalize, normalize, plan_lineage
from ..plans.normalize import vector
from ..sources import IntermediateStore, build_index, table
from ..traits import Trait
from ..tracers import trace, trace_by_subset_search
from . import sales_jump as jump
from .further import LENGTHS, OPAQUE, WAYS, traced_sequence
from .registry import _events, _user_slice
from .sequences import COLS, random_sequence


def timed(make: Callable[[], DataFrame]) -> tuple[float, int]:
    began = time.perf_counter()
    n = make().count()
    return round(time.perf_counter() - began, 3), n


def by_trait(spark: SparkSession, sf_dir: str) -> dict:
    """One step that five procedures trace, to the same rows."""
    cols = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    rows = table(spark, sf_dir, "lineitem").select(*cols).distinct().persist()
    rows.count()
    t = derive("mix", {"mixed": "l_partkey * 31 + l_suppkey"}, cols, cols)
    wanted = t(rows).where("l_orderkey % 1000 = 0").persist()
    out = {}
    for trait in (Trait.TOTAL_MAP, Trait.BACKWARD_KEY, Trait.FORWARD_KEY, Trait.DISPATCHER, Trait.KEY_PRESERVING, Trait.BLACK_BOX):
        seconds, n = timed(lambda trait=trait: trace(t, wanted, rows, trait, narrowed=False).lineage)
        out[trait.label] = {"sec": seconds, "rows": n}
    return out


def narrowing(spark: SparkSession, sf_dir: str) -> dict:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    t = flat_map_rows("lines with language", "transform(split(text, '\\n'), x -> struct(x AS line))", ("doc_id", "lang", "text"), ("lang", "line"), ("doc_id",), {"lang": "lang"})
    wanted = t(docs).where("lang = 'fr' AND length(line) < 12").distinct()
    return {str(on): dict(zip(("sec", "rows"), timed(lambda on=on: trace(t, wanted, docs, narrowed=on).lineage))) for on in (True, False)}


def sequences(spark: SparkSession, sf_dir: str) -> dict:
    """Long sequences with black boxes: steps, saved sets and bytes, seconds to load and to trace, in four ways."""
    events, out = IntermediateStore(spark, passing=True), {}
    rows = events.save("events", _events(spark, sf_dir).select(*COLS).distinct())
    for opaque in (0.0, OPAQUE):
        for n in LENGTHS:
            for way in WAYS:
                began = time.perf_counter()
                pipe, plan, store, result = traced_sequence(spark, rows, n, way, opaque)
                load = time.perf_counter() - began
                wanted = result.orderBy(*result.columns).limit(5)
                seconds, lineage = timed(lambda: pipe.trace_planned(wanted, rows, plan, store).lineage)
                saved = sum(m["bytes"] for m in store.manifest() if m["step"] != "result")
                out[f"{n} steps, {opaque:.0%} opaque, {way}"] = {"steps": len(plan.steps), "sets": len(store.sets) - 1, "bytes": saved, "load_sec": round(load, 3), "trace_sec": seconds, "rows": lineage}
                store.clear()
    return out


def policies(spark: SparkSession, sf_dir: str) -> dict:
    rows, out = jump.facts(spark, sf_dir), {}
    for policy in ("store", "auto", "recompute"):
        pipe, store = Pipeline(jump.tail("prod_id"), policy), IntermediateStore(spark)
        plan = plan_lineage(pipe.steps, normalized=False, all_sets=True)
        wanted = pipe.load(rows, plan, store).orderBy("prod_id").limit(3).persist()
        seconds, n = timed(lambda: pipe.trace_planned(wanted, rows, plan, store).lineage)
        out[policy] = {"sec": seconds, "rows": n, "sets": len(store.sets)}
        store.clear()
    return out


def indexes(spark: SparkSession, sf_dir: str) -> dict:
    """Traced sets of 1 to 1000 keys, by scan and by index."""
    cols = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    rows = table(spark, sf_dir, "lineitem").select(*cols)
    t = fold_groups("lines per order", {"l_orderkey": "l_orderkey"}, {"n": "count(1)"}, cols)
    index, out = build_index(t, rows, "function"), {}
    for k in (1, 10, 100, 1000):
        wanted = t(rows).where(F.col("l_orderkey") <= k).persist()
        wanted.count()
        scan, n = timed(lambda: trace(t, wanted, rows).lineage)
        found, m = timed(lambda: index.trace(wanted))
        out[str(k)] = {"scan_sec": scan, "index_sec": found, "rows": n, "same": n == m}
    return out


def searches(spark: SparkSession, sf_dir: str) -> dict:
    out = {}
    for n in (6, 10, 12):
        rows = _user_slice(spark, sf_dir, n=n)
        t = fold_groups("sums", {"g": "value % 3"}, {"total": "sum(value)"}, ("event_id", "user_id", "secs", "value"), keep_keys=False)
        wanted = t(rows).orderBy("total").limit(1)
        for prune in ("safe", "printed"):
            meter = Meter()
            seconds, found = timed(lambda: trace_by_subset_search(t, wanted, rows, prune=prune, meter=meter))
            out[f"{n} {prune}"] = {"sec": seconds, "calls": meter.total("calls"), "rows": found}
    return out


def greedy_against_all(spark: SparkSession, sf_dir: str, tries: int = 60) -> dict:
    same = 0
    for seed in range(tries):
        steps = random_sequence(7, seed, opaque=0.1)
        same += vector(normalize(steps)) == exhaustive_normalize(steps)[0]
    return {"sequences": tries, "greedy_is_best": same}


ABLATIONS = {"trait": by_trait, "narrowing": narrowing, "sequences": sequences, "policy": policies, "index": indexes, "search": searches, "greedy": greedy_against_all}
