"""Closed forms: grid shape, partner bounds, communication volume, policy choice, regret."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def grid_shape(hosts: int, rows: str = "larger") -> tuple[int, int]:
    """(rows, columns) closest to square; the larger factor goes to rows unless ``rows`` is 'smaller'."""
    if hosts < 1:
        raise ValueError("hosts must be positive")
    small = next(f for f in range(int(hosts**0.5), 0, -1) if hosts % f == 0)
    return (hosts // small, small) if rows == "larger" else (small, hosts // small)


def partner_bound(policy: str, hosts: int) -> int:
    """Most partners of a host over both phases."""
    r, c = grid_shape(hosts)
    return {"oec": hosts - 1, "iec": hosts - 1, "cart": r + c - 2}.get(policy, 2 * (hosts - 1))


def model_volume(policy: str, r: Column, u: Column, b: int = 8, f: float = 1.0, f2: float = 1.0, form: str = "printed") -> Column:
    """Bytes moved for ``u`` updates at replication ``r``; ``form`` 'mirrors' counts f*(r-1) in place of f*r-1."""
    part = (lambda x: F.lit(x) * (r - 1)) if form == "mirrors" else (lambda x: F.lit(x) * r - 1)
    terms = {"iec": r - 1, "oec": part(f), "hvc": part(f) + (r - 1), "cart": part(f) + part(f2)}
    return terms[policy] * u * b


def ec_hvc_breakeven(r_hybrid: float) -> float:
    """Replication of an edge-cut at which it moves as much as a hybrid cut of replication ``r_hybrid``."""
    return 2 * r_hybrid - 1


def choose_policy(offline: Column, long_running: Column, hosts: Column, cutoff: int = 32) -> Column:
    """Cartesian cut beyond the cutoff for offline or long runs, else edge-cut."""
    return F.when((hosts > cutoff) & (offline | long_running), "cart").otherwise("ec")


def regret(chosen: Column, best: Column) -> Column:
    """Per cent of the chosen run's time that the best policy would have saved."""
    return 100 * (chosen - best) / chosen


def comm_time(partners: Column, volume: Column, alpha: float, beta: float) -> Column:
    """Latency-bandwidth estimate of one phase."""
    return partners * alpha + volume * beta


INITIAL = {"cc": "UE", "pr": "IE", "bfs": "OE", "sssp": "OE", "bc": "OE"}


def initial_cut(app: str, policy: str, skew: str) -> str:
    """Initial edge-cut (OE, IE, UE) of an app; ``skew`` is 'both' for power-law on both sides or 'crawl'.

    pr starts from incoming edges but for ec and hvc on crawls; traversals start from outgoing ones but for ec and hvc on 'both'.
    """
    plain = policy in ("ec", "hvc")
    if app == "pr" and plain and skew == "crawl":
        return "OE"
    if app in ("bfs", "sssp", "bc") and plain and skew == "both":
        return "IE"
    return INITIAL[app]


def pattern_row(policy: str, hosts: int, total: int) -> tuple:
    """(policy, hosts, phases, partners, messages, bytes a message) of one full round that moves ``total`` bytes."""
    r, c = grid_shape(hosts)
    phases = {"cart": [r - 1, c - 1], "hvc": [hosts - 1, hosts - 1]}.get(policy, [hosts - 1])
    sent = hosts * sum(phases)
    return policy, hosts, len(phases), sum(phases), sent, total // sent if sent else 0


def breakeven_runs(part_a: Column, exec_a: Column, part_b: Column, exec_b: Column) -> Column:
    """Runs after which b's slower partitioning has paid off; null if it never does."""
    gain = exec_a - exec_b
    return F.when(gain > 0, F.greatest(F.ceil((part_b - part_a) / gain), F.lit(0)))


def geomean_ratio(base: Column, other: Column) -> Column:
    """Aggregate: geometric mean of base / other."""
    return F.exp(F.avg(F.ln(base / other)))
