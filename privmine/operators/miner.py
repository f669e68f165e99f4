"""Private miners. All that reaches the driver on the way is public or already noisy, but for what
:func:`private_depth` and :func:`private_kth` keep to themselves."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privmine.operators.candidates import alphabet_candidates, generate, next_candidates, score_candidates
from privmine.operators.depth import fill_profile, find_depth
from privmine.operators.exact import exact_topk, max_support_profile
from privmine.operators.histogram import choose_cap, post_process, private_histogram
from privmine.operators.support import count_by_tree, count_supports, release_counts, release_lazily
from privmine.operators.truncate import greedy_cut, random_cut, shared_cut
from privmine.plans import bounds, inference
from privmine.plans.budget import BudgetLedger
from privmine.plans.config import MinerConfig

#: Kept itemsets up to which candidates are made on the driver, where they are anyway; beyond it by joins.
DRIVER_ROWS = 20_000

RESULT = "size int, itemset array<int>, noisy long, report_est double, extend_est double, reported boolean, extended boolean"


@dataclass
class Level:
    size: int
    cap: int
    fan: int
    rate: float
    ratio: float
    report_cut: int | None
    extend_cut: int | None
    n_candidates: int
    kept: list[tuple]


@dataclass
class MiningResult:
    itemsets: DataFrame
    ledger: BudgetLedger
    levels: list[Level]
    histogram: dict[int, float]
    n: int
    minsup: float
    depth: int | None = None

    @property
    def reported(self) -> DataFrame:
        return self.itemsets.where("reported")


@dataclass
class Run:
    """What the levels of one run share."""

    tx: DataFrame
    letters: DataFrame
    cfg: MinerConfig
    ledger: BudgetLedger
    n: int
    minsup: float
    hist: dict[int, float] = field(default_factory=dict)
    cap: int = 0
    levels: list[Level] = field(default_factory=list)

    def find_cap(self, eps: float) -> None:
        cfg = self.cfg
        self.ledger.spend("histogram", eps, cfg.doubling)
        rows = private_histogram(self.tx, eps, cfg.card_max, self.n, cfg.noise, cfg.doubling).collect()
        self.hist = post_process({r["card"]: r["frac"] for r in rows}, cfg.hist_post)
        self.cap = cfg.cap or choose_cap(self.hist, cfg.coverage)

    def level(self, size: int, candidates: DataFrame, n_candidates: int, cut: DataFrame, cap: int, eps: float, known: list | None = None) -> Level:
        """Noisy counts of one level and what is kept of it."""
        cfg = self.cfg
        counts = count_by_tree(cut, known) if known else count_supports(cut, candidates, size)
        fan = bounds.sensitivity_level(size, cap, n_candidates, cfg.doubling)
        rate = self.ledger.spend("counts", eps, fan, size, cap)
        ratio = 1.0
        if cfg.thresholds == "dual":
            if cfg.cut != "none" and cfg.retain_mode != "none":
                ratio = inference.retain(self.hist, size, cap)
            report, extend = inference.cutoffs(self.minsup, rate, self.n, ratio, cfg.rho)
        else:
            report = extend = -int(-self.minsup // 1)
        if cfg.zero_cells == "lazy" and size == 1 and extend is not None and extend > 0:
            noisy = release_lazily(n_candidates, counts, rate, extend, "level1", cfg.noise, cfg.max_candidates)
        else:
            noisy = release_counts(candidates, counts, rate, f"level{size}", cfg.noise)
        rows = noisy.where(F.col("noisy") >= F.lit(extend)).limit(cfg.max_candidates + 1).collect() if extend is not None else []
        if len(rows) > cfg.max_candidates:
            raise ValueError(f"{len(rows)} itemsets of size {size} pass the threshold {self.minsup:g}")
        kept = sorted((tuple(r["itemset"]), r["noisy"]) for r in rows)
        out = Level(size, cap, fan, rate, ratio, report, extend, n_candidates, kept)
        self.levels.append(out)
        return out

    def result(self) -> MiningResult:
        rows = []
        for level in self.levels:
            if self.cfg.thresholds == "dual":
                report = lru_cache(None)(lambda x, v=level: inference.report_estimate(x, v.rate, self.n, v.ratio))
                extend = lru_cache(None)(lambda x, v=level: inference.extend_estimate(x, v.rate, self.n, v.ratio, self.cfg.rho))
            else:
                report = extend = float
            for itemset, noisy in level.kept:
                reported = level.report_cut is not None and noisy >= level.report_cut
                rows.append((level.size, list(itemset), noisy, report(noisy), extend(noisy), reported, True))
        frame = self.tx.sparkSession.createDataFrame(rows, RESULT)
        return MiningResult(frame, self.ledger, self.levels, self.hist, self.n, self.minsup)


def start(tx: DataFrame, letters: DataFrame, cfg: MinerConfig, ledger: BudgetLedger | None, minsup: float | None = None) -> Run:
    """A run has noise of its own: what it shares with another run is the data alone."""
    n = tx.count()  # the number of people is public
    cfg = replace(cfg, noise=cfg.noise.for_release())
    return Run(tx, letters, cfg, ledger or BudgetLedger(cfg.eps), n, cfg.threshold(n) if minsup is None else minsup)


def mine_singletons(tx: DataFrame, letters: DataFrame, cfg: MinerConfig) -> MiningResult:
    """Frequent letters: a share for the cap, the rest for the counts of the cut database; one threshold."""
    run = start(tx, letters, replace(cfg, thresholds="single"), None)
    cfg = run.cfg
    if cfg.cut == "none":
        eps, cut, cap = cfg.eps, within(tx, cfg), cfg.card_max
    else:
        share = cfg.budget.histogram(cfg.eps)
        run.find_cap(share)
        eps, cap = cfg.eps - share, run.cap
        cut = random_cut(tx, cap, cfg.noise.seed)
    run.level(1, alphabet_candidates(letters), letters.count(), cut, cap, eps)
    return run.result()


def within(tx: DataFrame, cfg: MinerConfig) -> DataFrame:
    """The noise of a run without a cut covers rows of ``card_max`` items: longer ones are cut to that, unless they are to be kept."""
    return tx if cfg.longer == "keep" else random_cut(tx, cfg.card_max, cfg.noise.seed, "card_max")


def mine_bounded(tx: DataFrame, letters: DataFrame, max_size: int, cfg: MinerConfig, eps: float | None = None, ledger: BudgetLedger | None = None, minsup: float | None = None) -> MiningResult:
    """All sizes up to ``max_size``. Every level cuts the original transactions anew, unless told otherwise."""
    run = start(tx, letters, cfg, ledger, minsup)
    cfg = run.cfg
    shares = cfg.budget.levels(cfg.eps if eps is None else eps, max_size)
    first = shares[0]
    if cfg.cut == "none":
        run.cap, cut = cfg.card_max, within(tx, cfg)
    else:
        share = cfg.budget.histogram(first)
        run.find_cap(share)
        first -= share
        cut = shared_cut(tx, run.cap, cfg.noise.seed) if cfg.noise.kind == "keyed" else random_cut(tx, run.cap, cfg.noise.seed)
    level = run.level(1, alphabet_candidates(letters), letters.count(), cut, run.cap, first)
    for size in range(2, max_size + 1):
        level = next_level(run, level, size, shares[size - 1], cut)
        if level is None:
            break
    return run.result()


def next_level(run: Run, previous: Level, size: int, eps: float, once: DataFrame) -> Level | None:
    """Candidates, scores, cut, counts; None if there are no candidates or the cap holds none."""
    cfg, spark = run.cfg, run.tx.sparkSession
    if len(previous.kept) < size:
        return None
    if len(previous.kept) <= DRIVER_ROWS:
        known = generate(dict(previous.kept), size)
    else:
        before = spark.createDataFrame([(list(s), n) for s, n in previous.kept], "itemset array<int>, noisy long")
        scored = score_candidates(next_candidates(before, size), before, size).limit(cfg.max_candidates + 1).collect()
        known = sorted((tuple(r["itemset"]), r["score"]) for r in scored)
    if len(known) > cfg.max_candidates:
        raise ValueError(f"more than {cfg.max_candidates} candidates of size {size}")
    if not known:
        return None
    if cfg.cut == "none":
        cap, cut = cfg.card_max, once
    elif cfg.recut == "once":
        cap, cut = run.cap, once
    else:
        state = {"cap": run.cap, "card_max": cfg.card_max, "n_candidates": len(known), "eps": eps, "minsup": run.minsup}
        cap = cfg.policy.choose(size, state)
        if size > cap:
            return None
        cut = greedy_cut(run.tx, known, cap, cfg.refresh, cfg.overflow) if cfg.cut == "greedy" else random_cut(run.tx, cap, cfg.noise.seed, f"cut{size}")
    if size > cap:
        return None
    candidates = spark.createDataFrame([(list(s),) for s, _ in known], "itemset array<int>")
    return run.level(size, candidates, len(known), cut, cap, eps, [s for s, _ in known])


def mine_naive(tx: DataFrame, letters: DataFrame, max_size: int, cfg: MinerConfig) -> MiningResult:
    """One random cut for all levels and one threshold."""
    return mine_bounded(tx, letters, max_size, replace(cfg, cut="random", recut="once", thresholds="single"))


def mine_uncut(tx: DataFrame, letters: DataFrame, max_size: int, cfg: MinerConfig) -> MiningResult:
    """Noise for the largest cardinality that is possible, and no cut."""
    return mine_bounded(tx, letters, max_size, replace(cfg, cut="none", thresholds="single"))


def deepest(letters: DataFrame, cfg: MinerConfig) -> int:
    """The largest size that may be mined: as given, or else what the alphabet and ``card_max`` allow."""
    if cfg.max_size is not None:
        return cfg.max_size
    most = min(letters.count(), cfg.card_max)
    return most if cfg.size_limit is None else min(most, cfg.size_limit)


def private_depth(tx: DataFrame, letters: DataFrame, cfg: MinerConfig, eps: float, ledger: BudgetLedger, minsup: float) -> int:
    """The exact profile stays in here."""
    cfg = replace(cfg, noise=cfg.noise.for_release())
    outcomes = deepest(letters, replace(cfg, max_size=None))
    floor = minsup * cfg.floor_fraction
    best = {r["size"]: r["best"] for r in max_support_profile(tx, floor, outcomes).collect()}
    ledger.spend("depth", eps, cfg.doubling)
    return find_depth(fill_profile(best, outcomes, floor, cfg.tail), minsup, eps / cfg.doubling, cfg.noise, cfg.depth_method)


def mine_private(tx: DataFrame, letters: DataFrame, cfg: MinerConfig, eps: float | None = None, ledger: BudgetLedger | None = None, minsup: float | None = None) -> MiningResult:
    """The depth first (unless ``max_size`` gives it), then all sizes up to it."""
    eps = cfg.eps if eps is None else eps
    ledger = ledger or BudgetLedger(cfg.eps)
    if minsup is None:
        minsup = cfg.threshold(tx.count())
    depth = cfg.max_size
    if depth is None:
        share = cfg.budget.depth_share * eps
        depth = private_depth(tx, letters, cfg, share, ledger, minsup)
        eps -= share
    out = mine_bounded(tx, letters, max(1, depth), cfg, eps, ledger, minsup)
    out.depth = depth
    return out


def private_kth(tx: DataFrame, letters: DataFrame, k: int, cfg: MinerConfig, eps: float, ledger: BudgetLedger) -> int:
    """The k-th largest support with noise, of all sizes that are mined; the exact one stays in here. 0 if there are fewer."""
    cfg = replace(cfg, noise=cfg.noise.for_release())
    best = exact_topk(tx, k, max_size=deepest(letters, cfg)).agg(F.count(F.lit(1)).alias("n"), F.min("support").alias("kth")).first()
    ledger.spend("kth support", eps, cfg.doubling)
    return (best["kth"] if best["n"] >= k else 0) + cfg.noise.draw(eps / cfg.doubling, "kth", k)


def mine_topk(tx: DataFrame, letters: DataFrame, k: int, cfg: MinerConfig, trim: bool = True) -> MiningResult:
    """The ``k`` best, by mining at the noisy k-th support."""
    ledger = BudgetLedger(cfg.eps)
    share = cfg.budget.kth_share * cfg.eps
    minsup = max(1, private_kth(tx, letters, k, cfg, share, ledger))
    out = mine_private(tx, letters, cfg, cfg.eps - share, ledger, minsup)
    if trim:
        out.itemsets = out.reported.orderBy(F.desc("report_est"), "size", "itemset").limit(k)
    return out


def as_threshold(topk, exact: DataFrame):
    """A top-k method as a threshold method: k is the true number of frequent itemsets, which is not private."""
    return topk(exact.count())


class PrivateMiner:
    """``PrivateMiner(cfg).fit(tx, letters)`` gives a :class:`MiningResult`."""

    def __init__(self, cfg: MinerConfig):
        self.cfg = cfg

    def fit(self, tx: DataFrame, letters: DataFrame) -> MiningResult:
        return mine_private(tx, letters, self.cfg)
