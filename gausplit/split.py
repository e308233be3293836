"""Gaussian-split clustering: grow the number of centers where projections are not normal.

A round: Lloyd passes, one fused pass that refines and proposes the next pairs, one test, driver decisions on
O(k) rows. The points are cached once; every round's plan starts from the cache and a few literals, so lineage stays
flat. Only O(k x dims) rows reach the driver.
"""

from __future__ import annotations

import json
from array import array
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit import normality as no
from gausplit.cost import Ledger
from gausplit.functions.normal import critical_value
from gausplit.lloyd import Centers, _collect, assign, lloyd_pass, merged, pack, packed, refine_and_propose
from gausplit.plans.scratch import LARGE_ROWS, cut_at, drop
from gausplit.seeding import seed_centers
from gausplit.sources.points import valid


class History(Sequence):
    """Rows of the trace as dicts, made when they are read: a long run has some ten rows for each center found, which are held as columns."""

    DECISIONS = ("split", "keep", "open", "drop")

    def __init__(self) -> None:
        self.ints, self.decision, self.a2, self.pos, self.at = array("q"), array("b"), array("d"), array("d"), array("q", [0])

    def add(self, rnd: int, cid: int, parent: int | None, pos: np.ndarray, n: int, a2_star: float | None, decision: str) -> None:
        """``parent`` is None for a cluster that is tested, or the cluster of a child."""
        self.ints.extend((rnd, cid, -1 if parent is None else parent, n))
        self.decision.append(self.DECISIONS.index(decision))
        self.a2.append(np.nan if a2_star is None else a2_star)
        self.pos.frombytes(np.ascontiguousarray(pos, float).tobytes())
        self.at.append(len(self.pos))

    def __len__(self) -> int:
        return len(self.a2)

    def __getitem__(self, i):
        if isinstance(i, slice):
            return [self[j] for j in range(*i.indices(len(self)))]
        i = range(len(self))[i]
        rnd, cid, parent, n = self.ints[4 * i : 4 * i + 4]
        a2 = self.a2[i]
        return {
            "round": rnd, "cid": cid, "parent": max(parent, 0), "role": "parent" if parent < 0 else "child", "pos": self.pos[self.at[i] : self.at[i + 1]].tolist(), "n": n,
            "a2_star": None if np.isnan(a2) else a2, "decision": self.DECISIONS[self.decision[i]],
        }

    def __iter__(self) -> Iterator[dict]:
        return (self[i] for i in range(len(self)))

    @property
    def last_round(self) -> int:
        return max(self.ints[::4], default=0)


@dataclass
class SplitModel:
    """Found centers with their sizes, and the round-by-round trace."""

    centers: Centers
    history: History = field(default_factory=History)
    ledger: Ledger = field(default_factory=Ledger)
    strategy_log: list[dict] = field(default_factory=list)
    reasons: dict[int, str] = field(default_factory=dict)
    invalid: int = 0  # rows that could not be used

    @property
    def k(self) -> int:
        return len(self.centers.cids)

    @property
    def rounds(self) -> int:
        return self.history.last_round

    def predict(self, points: DataFrame, engine: str = "arrow") -> DataFrame:
        return assign(points, self.centers, engine)

    def to_df(self, spark: SparkSession) -> DataFrame:
        n = self.centers.n if self.centers.n is not None else np.zeros(self.k, int)
        return spark.createDataFrame([(int(c), p.tolist(), int(m), self.reasons.get(int(c), "")) for c, p, m in zip(self.centers.cids, self.centers.pos, n, strict=True)], "cid long, pos array<double>, n long, reason string")

    def history_df(self, spark: SparkSession) -> DataFrame:
        """One row per round and center that was in play."""
        rows = [(h["round"], h["cid"], h["parent"], h["role"], h["pos"], h["n"], h["a2_star"], h["decision"]) for h in self.history]
        return spark.createDataFrame(rows, "round int, cid long, parent_cid long, role string, pos array<double>, n long, a2_star double, decision string")

    def save(self, spark: SparkSession, path: str) -> None:
        meta = json.dumps({"rounds": self.rounds, "reads": self.ledger.total("reads"), "distances": self.ledger.total("distances")})
        self.to_df(spark).withColumn("meta", F.lit(meta)).coalesce(1).write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> SplitModel:
        rows = spark.read.parquet(path).orderBy("cid").collect()
        c = Centers.of({r["cid"]: np.array(r["pos"]) for r in rows})
        c.n = np.array([r["n"] for r in rows])
        return SplitModel(c, reasons={r["cid"]: r["reason"] for r in rows if r["reason"]})


def _distinct(pair: tuple) -> bool:
    return pair[0] is not None and pair[1] is not None and bool(np.any(pair[0] != pair[1]))


def load(points: DataFrame, invalid: str = "drop") -> tuple[DataFrame, int, int]:
    """(id, features) of the usable rows, how many those are, and how many are not.

    Usable: an id, and finite values as many as most such rows have (of two lengths that are equally frequent the smaller).
    ``invalid="raise"`` refuses a table with other rows.
    """
    x = points.select(F.col("id").cast("long").alias("id"), F.col("features").cast("array<double>").alias("features"))
    bad = F.exists("features", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    fine = F.col("id").isNotNull() & ~F.coalesce(bad, F.lit(True)) & (F.size("features") > 0)
    sizes = {r["d"]: r["n"] for r in x.groupBy(F.when(fine, F.size("features")).alias("d")).agg(F.count(F.lit(1)).alias("n")).collect()}
    dims, n = max(((d, m) for d, m in sizes.items() if d is not None), key=lambda v: (v[1], -v[0]), default=(0, 0))
    lost = sum(sizes.values()) - n
    if lost and invalid == "raise":
        raise ValueError(f"{lost} of {lost + n} rows have no id or no {dims} finite values")
    return (valid(x, dims) if lost else x), n, lost


@dataclass
class Held:
    """Points that are dealt, checked and packed once, for several runs; ``x`` (id, features) gives the seeds."""

    x: DataFrame
    rows: DataFrame
    n: int
    invalid: int

    @staticmethod
    def of(points: DataFrame, invalid: str = "drop") -> Held:
        """``points`` stay in their partitions; persist them before, they are read three times here and once a run."""
        x, n, lost = load(points, invalid)
        rows = pack(x).persist(StorageLevel.MEMORY_AND_DISK)
        rows.count()
        return Held(x, rows, n, lost)

    def release(self) -> None:
        self.rows.unpersist()


def gaussian_split(
    points: DataFrame | Held, *, k_init: int = 1, lloyd_passes: int = 2, alpha: float = 1e-4, strategy: str = "auto", combine: str = "majority",
    min_samples: int = no.MIN_SAMPLES, max_rounds: int = 30, max_k: int | None = None, settled: str = "freeze", membership: str = "free",
    seeding: str = "random", correction: str = "stephens4_25", max_test_n: int | None = None, reduce_slots: int | None = None,
    heap_bytes: int | None = None, seed: int = 0, persist: bool = True, partitions: int | None = None, warmup_fraction: float | None = None,
    warmup_until: int = 8, fuse_rounds: bool = False, reopen: float | None = None, invalid: str = "drop",
) -> SplitModel:
    """Finds k and the centers of ``points`` (id, features). Rows that cannot be used are left out and counted (:func:`load`).

    ``partitions``: points are dealt by id hash once, into so many partitions (None: the session's number); 0 leaves them as
    they are, for tables whose order says nothing about clusters. ``strategy``: auto, by_partition, by_cluster, by_rank or
    histogram. A cluster that passes its test keeps the center it had when the round began; ``settled="refine"`` moves it on
    in later passes instead. Found centers compete for points in both. ``membership="bound"`` binds each point to its
    cluster and writes that down every round. ``fuse_rounds``: the read that refines and proposes tests as well, on the lines
    between the children as they enter it, so that a round has one read less (only where the test is by partition).

    Extensions, off by default. ``reopen``: points are not bound to clusters, so a found center can later gain points that
    were never in its test; one that has grown by this share since then is opened again. ``warmup_fraction`` runs the rounds
    on a hash sample until there are ``warmup_until`` centers or nothing is left to split; then, for good, on all points, and
    what was found on the sample is tested again.

    ``points`` can be :class:`Held`, which stay as they were dealt.
    """
    rest = (
        k_init, lloyd_passes, alpha, strategy, combine, min_samples, max_rounds, max_k, settled, membership, seeding, correction, max_test_n,
        reduce_slots, heap_bytes, seed, persist, warmup_fraction, warmup_until, fuse_rounds, reopen, invalid,
    )
    if isinstance(points, Held):
        return _split(points, SplitModel(Centers(np.zeros(0, np.int64), np.zeros((0, 0)))), *rest)
    spark = points.sparkSession
    model = SplitModel(Centers(np.zeros(0, np.int64), np.zeros((0, 0))))
    raw = points.select(F.col("id").cast("long").alias("id"), "features")
    if partitions != 0:  # slices of a sorted table would be biased
        raw = raw.repartition(partitions or int(spark.conf.get("spark.sql.shuffle.partitions")), "id")
    if persist:  # made once: the check, the seeds and the packing read it
        raw = raw.persist(StorageLevel.MEMORY_AND_DISK)
    try:
        return _split(raw, model, *rest)
    finally:
        if persist:
            raw.unpersist()


def _split(
    raw, model, k_init, lloyd_passes, alpha, strategy, combine, min_samples, max_rounds, max_k, settled, membership, seeding, correction, max_test_n,
    reduce_slots, heap_bytes, seed, persist, warmup_fraction, warmup_until, fuse_rounds, reopen, invalid,
) -> SplitModel:
    """The rounds of :func:`gaussian_split` on points that are dealt and held."""
    given = raw if isinstance(raw, Held) else None
    x, n_all, model.invalid = load(raw, invalid) if given is None else (given.x, given.n, given.invalid)
    spark, ledger, next_id = x.sparkSession, model.ledger, 1
    ledger.scan("check", 0, 0)
    if not n_all:
        return model
    limits = no.cluster_limits(spark)
    slots, heap = reduce_slots or limits[0], heap_bytes or limits[1]
    critical = critical_value(alpha, correction)
    if max_test_n:
        reopen = None  # the test no longer counts a cluster's points
    warm = warmup_fraction is not None and membership != "bound"
    small = None if not warm else x.where(F.pmod(F.xxhash64("id", F.lit(97)), F.lit(1 << 20)) < int(warmup_fraction * (1 << 20)))
    cached: list[DataFrame] = []  # packed points
    held: list[DataFrame] = []  # tables of memberships: the last one is in use
    try:
        start = seed_centers(x, 2 * k_init, seeding, seed)
        ledger.scan("seed", 0, 0)
        if given is not None:
            x = given.rows
        elif persist or membership == "bound":
            x = pack(x, membership != "bound")  # bound points are not searched: they keep their order
            if persist:
                cached.append(x.persist(StorageLevel.MEMORY_AND_DISK))
            if persist and not warm:
                x.count()
                raw.unpersist()  # no longer needed
        # Slices are partitions; all other steps can use more slots than there are partitions.
        wide = x
        if packed(x) and not warm and x.rdd.getNumPartitions() < spark.sparkContext.defaultParallelism:
            wide = x.repartition(spark.sparkContext.defaultParallelism)
            if persist:
                cached.append(wide.persist(StorageLevel.MEMORY_AND_DISK))
        small = x if small is None else small
        if len(start) < 2:
            if len(start):
                model.centers = Centers(np.array([1]), start, np.array([n_all]))
                model.reasons[1] = "too_few"
            return model
        parents: dict[int, np.ndarray] = {}
        settled_at: dict[int, np.ndarray] = {}
        pairs: dict[int, tuple] = {}
        for i in range(len(start) // 2):
            pairs[next_id] = (start[2 * i], start[2 * i + 1])
            parents[next_id] = (start[2 * i] + start[2 * i + 1]) / 2
            next_id += 1
        counts: dict[int, int] = {}
        bound = wide.mapInArrow(kn.own_kernel(1), kn.OWNED) if membership == "bound" else None
        if bound is not None and len(pairs) > 1:
            raise ValueError("bound membership starts from one cluster")
        # Pairs whose points coincide cannot be split.
        for cid in [c for c, p in pairs.items() if not _distinct(p)]:
            settled_at[cid] = parents.pop(cid)
            model.reasons[cid] = "zero_direction"
            pairs.pop(cid)
        tested: dict[int, int] = {}

        def grown(size: dict, proposal: dict) -> list[int]:
            if reopen is None or membership == "bound" or (max_k is not None and len(settled_at) + len(pairs) >= max_k):
                return []
            return [i for i in sorted(settled_at) if i in tested and size[i] > (1 + reopen) * tested[i] + min_samples and _distinct(proposal[i])]

        def look(step: str) -> tuple[dict, dict, dict]:
            """What the found centers hold now: positions, sizes, proposals; one read."""
            every = Centers.of({**parents, **settled_at})
            last = refine_and_propose(wide, every, seed + ledger.round, "fused")
            ledger.scan(step, int(last.n.sum()), len(every.cids), shuffled=last.moved)
            ids = last.cids.tolist()
            return dict(zip(ids, last.pos, strict=True)), dict(zip(ids, last.n.tolist(), strict=True)), dict(zip(ids, last.picks, strict=True))

        for rnd in range(1, max_rounds + 1):
            ledger.round = rnd
            if warm and (not pairs or len(pairs) + len(settled_at) >= warmup_until):
                warm, small = False, x
                if settled_at:  # found on the sample: test again
                    _, size, proposal = look("leave_sample")
                    for cid in [c for c in sorted(settled_at) if _distinct(proposal[c])]:
                        pairs[cid], parents[cid] = proposal[cid], settled_at.pop(cid)
                        model.reasons.pop(cid, None)
            if not pairs and settled_at and reopen is not None:
                at, size, proposal = look("reopen")
                counts.update(size)
                for cid in grown(size, proposal):
                    pairs[cid], parents[cid] = proposal[cid], settled_at.pop(cid) if settled == "freeze" else at[cid]
                    settled_at.pop(cid, None)
                    model.reasons.pop(cid, None)
            if not pairs:
                break
            # Children of all open parents, refined together with the settled centers.
            kids: dict[int, tuple[int, int]] = {}
            play: dict[int, np.ndarray] = {}
            for cid, (a, b) in sorted(pairs.items()):
                kids[cid] = (next_id, next_id + 1)
                play[next_id], play[next_id + 1] = a, b
                next_id += 2
            frozen = {c: p.copy() for c, p in settled_at.items()}
            play |= settled_at
            c = Centers.of(play)
            largest = max(counts.get(cid, n_all) for cid in kids)
            how = no.choose_strategy(len(pairs), largest, slots, heap) if strategy == "auto" else strategy

            def hold(c: Centers, frozen=frozen) -> Centers:
                if settled == "freeze":
                    for i, cid in enumerate(c.cids.tolist()):
                        if cid in frozen:
                            c.pos[i] = frozen[cid]
                return c

            verdict = entered = None
            passes = wide if small is x else small
            # Found centers that neither move nor open again need no sums.
            wanted = np.isin(c.cids, [kid for two in kids.values() for kid in two]) if settled == "freeze" and reopen is None else None
            if bound is not None:
                c, entered = _bound_round(bound, c, kids, hold, lloyd_passes + 1, seed + rnd, ledger)
            else:
                for _ in range(max(0, lloyd_passes)):
                    c = hold(lloyd_pass(passes, c, ledger, wanted=wanted))
                if fuse_rounds and how == "by_partition":
                    entering = dict(zip(c.cids.tolist(), c.pos, strict=True))
                    if rnd == 1 and k_init == 1 and 1 in kids and c.n is not None and c.n.sum():
                        parents[1] = _joined(c, kids[1])
                    line = {cid: (entering[a], entering[b]) for cid, (a, b) in kids.items()}
                    line = {cid: p for cid, p in line.items() if _distinct(p)}
                    c, verdict = _refine_and_test(small, c, Centers.of({**parents, **settled_at}), line, seed + rnd, combine, critical, min_samples, correction, ledger)
                    c = hold(c)
                else:
                    c = hold(refine_and_propose(passes, c, seed + rnd, "fused", ledger, wanted))
            pos = dict(zip(c.cids.tolist(), c.pos, strict=True))
            size = dict(zip(c.cids.tolist(), c.n.tolist(), strict=True))
            proposal = dict(zip(c.cids.tolist(), c.picks, strict=True))
            for cid in settled_at:
                settled_at[cid], counts[cid] = pos[cid], size[cid]
            again = grown(size, proposal) if not warm else []
            now = {cid: (pos[a], pos[b]) for cid, (a, b) in kids.items()}
            if rnd == 1 and k_init == 1 and 1 in kids and verdict is None and size[kids[1][0]] + size[kids[1][1]]:
                parents[1] = _joined(c, kids[1])  # a root's own center is the mean of its points
            # Test.
            everyone = Centers.of({**parents, **settled_at})
            to_test = {cid: p for cid, p in now.items() if _distinct(p)}
            largest = max((size[a] + size[b] for a, b in kids.values()), default=0)
            if verdict is None and strategy == "auto":
                how = no.choose_strategy(len(to_test), largest, slots, heap)
            model.strategy_log.append({"round": rnd, "clusters": len(to_test), "largest": largest, "more_than_slots": len(to_test) > slots, "heap_ok": no.estimate_test_heap([largest]) < 0.66 * heap, "strategy": how})
            if verdict is None:
                sizes = {cid: size[a] + size[b] for cid, (a, b) in kids.items()}
                verdict = _test(small if how == "by_partition" else passes, bound, everyone, to_test, how, combine, critical, min_samples, correction, max_test_n, ledger, sizes)
            # Where every slice abstained, the whole cluster decides in the same round.
            unsure = {i: p for i, p in to_test.items() if how == "by_partition" and bound is None and i in verdict and verdict[i][2] is None and verdict[i][0] >= min_samples}
            if unsure:
                verdict |= _test(passes, bound, everyone, unsure, "by_cluster", combine, critical, min_samples, correction, None, ledger, {i: size[a] + size[b] for i, (a, b) in kids.items()}, "retest")
            # Decide.
            opened: dict[int, tuple] = {}
            next_parents: dict[int, np.ndarray] = {}
            budget = (max_k - len(settled_at) - len(kids)) if max_k is not None else 1 << 60
            for cid, (a, b) in sorted(kids.items()):
                n, a2, reject = verdict.get(cid, (0, None, None))
                reason = ""
                if cid not in to_test:
                    reason = "zero_direction"
                elif n < min_samples:
                    reason = "too_few"
                elif reject is None:
                    reason = "zero_variance" if a2 is None else "undecided"
                split = bool(reject) and not reason and size[a] > 0 and size[b] > 0 and budget > 0
                if bool(reject) and not split and not reason:
                    reason = "max_k" if budget <= 0 else "empty_child"
                model.history.add(rnd, cid, None, parents[cid], int(size[a] + size[b]), a2, "split" if split else "keep")
                for kid in (a, b):
                    model.history.add(rnd, kid, cid, pos[kid], int(size[kid]), None, "open" if split else "drop")
                if not split:
                    settled_at[cid], counts[cid], tested[cid] = parents[cid], int(size[a] + size[b]), int(n)
                    if reason:
                        model.reasons[cid] = reason
                    continue
                budget -= 1
                for kid in (a, b):
                    counts[kid] = int(size[kid])
                    if _distinct(proposal[kid]):
                        opened[kid], next_parents[kid] = proposal[kid], pos[kid]
                    else:
                        settled_at[kid] = pos[kid]
                        model.reasons[kid] = "too_few"
            for cid in again:
                opened[cid], next_parents[cid] = proposal[cid], settled_at.pop(cid)
                model.reasons.pop(cid, None)
            pairs, parents = opened, next_parents
            if bound is not None:
                bound = _rebind(bound, entered, kids, settled_at, held)
        for cid, p in parents.items():  # rounds ran out
            settled_at[cid] = p
            model.reasons[cid] = "max_rounds"
        final = Centers.of(settled_at)
        final.n = np.array([counts.get(int(i), 0) for i in final.cids])
        if membership != "bound" and (warmup_fraction is not None or settled == "freeze"):
            held_now = lloyd_pass(wide, final)  # sizes under the final centers
            final.n = held_now.n
            ledger.scan("report", n_all, len(final.cids), shuffled=held_now.moved)
        model.centers = final
        return model
    finally:
        for path in held:
            drop(spark, path)
        for table in cached:
            table.unpersist()


def _joined(c: Centers, kids: tuple[int, int]) -> np.ndarray:
    """Mean of the points of two children."""
    at = [int(np.flatnonzero(c.cids == k)[0]) for k in kids]
    return np.average(c.pos[at], axis=0, weights=c.n[at])


def _refine_and_test(x, c: Centers, parents: Centers, line: dict, seed: int, combine: str, critical: float, min_samples: int, correction: str, ledger):
    """Refined centers with picks, and cid -> (n, a2_star, reject): one read, one shuffle of partial rows."""
    dims = c.pos.shape[1]
    sc = x.sparkSession.sparkContext
    shared = sc.broadcast(((c.cids, c.pos), no.directions(parents, line)))
    rows = x.mapInArrow(kn.refine_test_kernel(shared, seed, min_samples, correction), "kind int, a2_star double, " + kn.sums_schema(dims, True))
    got = rows.groupBy("kind", "cid").agg(*merged(dims, True), *no.slice_sums(critical)).select("*", *no.merge_rule(critical, combine)).collect()
    out = _collect([r for r in got if not r["kind"]], c, True)
    verdict = {r["cid"]: (r["n"], r["a2_star"], r["reject"]) for r in got if r["kind"]}
    ledger.scan("refine_propose_test", int(out.n.sum()), len(c.cids) + len(parents.cids), shuffled=sum(r["parts"] for r in got), tests=len(line))
    return out, verdict


def _test(x, bound, everyone, to_test, how, combine, critical, min_samples, correction, max_test_n, ledger, sizes, step: str = "test") -> dict:
    """cid -> (n, a2_star, reject), and what it cost."""
    if not to_test:
        return {}
    if how == "by_partition" and bound is None:
        rows = no.combine(no.by_partition(x, everyone, to_test, min_samples, correction), critical, combine).collect()
        ledger.scan(step, _points(x, ledger), len(everyone.cids), shuffled=sum(r["slices"] for r in rows), tests=len(to_test))
        return {r["parent_cid"]: (r["n"], r["a2_star"], r["reject"]) for r in rows}
    if how in ("by_cluster", "by_partition") and not max_test_n:
        rows = no.in_cells(x if bound is None else bound, everyone, to_test, sizes, correction)
        ledger.scan(step, _points(x, ledger), 0 if bound is not None else len(everyone.cids), shuffled=sum(r[3] for r in rows), tests=len(to_test))
        return {cid: (n, a2, None if a2 is None else a2 > critical) for cid, n, a2, _ in rows}
    proj = project_bound(bound, everyone, to_test) if bound is not None else no.project(x, everyone, to_test)
    several = how in ("by_rank", "histogram") or max_test_n  # these read the projections more than once
    if several:
        proj = proj.persist(StorageLevel.MEMORY_AND_DISK)
    try:
        kept = no.sampled(proj, max_test_n)
        test = {"by_cluster": no.by_cluster, "by_partition": no.by_cluster, "by_rank": no.by_rank, "histogram": no.by_histogram}[how]
        rows = test(kept, correction=correction).collect()
    finally:
        if several:
            proj.unpersist()
    n = sum(r["n"] for r in rows)
    ledger.scan(step, _points(x, ledger), 0 if bound is not None else len(everyone.cids), shuffled=n, tests=len(to_test))
    return {r["parent_cid"]: (r["n"], r["a2_star"], None if r["a2_star"] is None else r["a2_star"] > critical) for r in rows}


def _points(x: DataFrame, ledger) -> int:
    """Points of this round's passes (all of them, or the sample)."""
    last = [r for r in ledger.rows if r["round"] == ledger.round and r["centers"]]
    return last[-1]["distances"] // last[-1]["centers"] if last else 0


def _bound_round(bound, c: Centers, kids, hold, passes, seed, ledger):
    """Passes in which a point only meets the two children of its own cluster: 2 n distances a pass. Also what the last pass started from."""
    spark, dims = bound.sparkSession, c.pos.shape[1]
    for i in range(passes):
        last = i == passes - 1
        entered = (c.cids, c.pos.copy(), _owners(c, kids))
        sums = (bound if last else bound.drop("ids")).mapInArrow(kn.bound_sum_kernel(spark.sparkContext.broadcast(entered), seed if last else None), kn.sums_schema(dims, last))
        c = hold(_collect(sums.groupBy("cid").agg(*merged(dims, last)).collect(), c, last))
        ledger.scan("refine_propose" if last else "lloyd", int(c.n.sum()), 2, shuffled=c.moved)
    return c, entered


def _owners(c: Centers, kids) -> tuple:
    """Ids of the clusters that points are bound to, ascending, and the indices of each one's two centers."""
    at = {cid: i for i, cid in enumerate(c.cids.tolist())}
    child = {k for two in kids.values() for k in two}
    two = {cid: (i, i) for cid, i in at.items() if cid not in child} | {own: (at[a], at[b]) for own, (a, b) in kids.items()}
    return (np.array(sorted(two), np.int64), *np.array([two[i] for i in sorted(two)], np.int64).reshape(-1, 2).T)


def _rebind(bound, entered, kids, settled_at, held: list):
    """Points of split clusters go to their child, all others stay; written down, as binding demands; the table before goes."""
    split = np.array([cid for cid in kids if cid not in settled_at], np.int64)
    if not len(split):
        return bound
    shared = bound.sparkSession.sparkContext.broadcast((*entered, split))
    out, path = cut_at(bound.mapInArrow(kn.rebind_kernel(shared), kn.OWNED), "bound", LARGE_ROWS)
    for old in held:
        drop(bound.sparkSession, old)
    held[:] = [path]
    return out


def project_bound(bound: DataFrame, parents: Centers, pairs: dict) -> DataFrame:
    """(parent_cid, t) without any search: membership is known."""
    shared = bound.sparkSession.sparkContext.broadcast(no.directions(parents, pairs))
    return bound.mapInArrow(kn.bound_projection_kernel(shared), "parent_cid long, t double")
