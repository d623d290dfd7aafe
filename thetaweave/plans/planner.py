"""Which plan for which join, and what it will cost."""

from __future__ import annotations

from dataclasses import dataclass

from thetaweave.spec import Band, JoinSpec, TierConfig, TimeWindow

SMALL_WINDOW = 512  # where the block equi-join and the two tiers take about as long
BLOCK_ROWS = 1 << 20


@dataclass(frozen=True)
class Plan:
    strategy: str  # 'hash', 'grid' or 'two_tier'
    delta: int
    blocks: int
    visits_per_probe: int
    note: str


def pick_delta(slide: int, lanes: int, target_rows: int = BLOCK_ROWS) -> int:
    """The slide itself if a block of it fits, else its largest divisor under the larger of slide / lanes and the target."""
    if slide <= target_rows:
        return slide
    top = max(slide // lanes, target_rows)
    return max(d for i in range(1, int(slide**0.5) + 1) if slide % i == 0 for d in (i, slide // i) if d <= top)


def choose(spec: JoinSpec, window, rows: int, lanes: int = 4, rows_per_second: float | None = None) -> Plan:
    """Equality: the hash join wins.  A short window: block equi-join with residuals.  Else two tiers."""
    timed = isinstance(window, TimeWindow)
    length = int(window.length * (rows_per_second or 1)) if timed else window.length
    delta = window.slide if timed else pick_delta(window.slide, lanes)
    blocks = -(-rows // delta) if not timed else -(-rows // max(1, int(delta * (rows_per_second or 1))))
    visits = window.length // delta
    if spec.equalities:
        return Plan("hash", delta, blocks, 0, "an equality conjunct: hash join with residual conditions")
    if length <= SMALL_WINDOW:
        return Plan("grid", delta, blocks, visits, "a window of few tuples: equi-join on live blocks")
    note = "band conjuncts only" if all(isinstance(c, Band) for c in spec.conjuncts) else "inequalities through permutations"
    return Plan("two_tier", delta, blocks, visits, note)


def explain_plan(spec: JoinSpec, window, rows: int, lanes: int = 4) -> str:
    p = choose(spec, window, rows, lanes)
    return f"{p.strategy}: delta {p.delta}, {p.blocks} blocks, {p.visits_per_probe} visits for each probe ({p.note})"


def run(df, spec: JoinSpec, window, rows: int, tiers: TierConfig | None = None):
    """The chosen plan of a self join, as counts."""
    from thetaweave.operators.baselines import hash_window_join
    from thetaweave.operators.two_tier import grid_block_join, two_tier_join

    plan = choose(spec, window, rows)
    tiers = (tiers or TierConfig()).but(delta=plan.delta)
    if plan.strategy == "hash":
        return hash_window_join(df, spec, window)
    return grid_block_join(df, spec, window, tiers) if plan.strategy == "grid" else two_tier_join(df, spec, window, tiers)
