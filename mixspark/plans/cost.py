"""Cost model: scans, rows, statements and text of each strategy, and the choice among them."""

from __future__ import annotations

import math
from dataclasses import dataclass

STRATEGIES = ("horizontal", "vertical", "hybrid", "fused")


@dataclass(frozen=True)
class Limits:
    """Recommended sizes, and the soft cliffs of generated code."""

    n: int = 100_000_000
    p: int = 100
    k: int = 100
    pk: int = 1000
    statement_chars: int = 50_000
    code_fields: int = 100
    iterations: int = 20

    def warnings(self, n: int, p: int, k: int, iterations: int = 10) -> list[str]:
        out = [f"{name} = {got} is beyond the recommended {most}" for name, got, most in (("p", p, self.p), ("k", k, self.k), ("p * k", p * k, self.pk)) if got > most]
        if n > 1_000_000 and iterations > self.iterations:
            out.append(f"more than {self.iterations} iterations on {n} points")
        return out


LIMITS = Limits()


def scans(strategy: str, k: int) -> dict[str, int]:
    """Logical scans of an iteration by the size of what is scanned: n, pn, kn or kpn rows."""
    return {
        "horizontal": {"n": 2 * k + 4, "pn": 0, "kn": 0, "kpn": 0},
        "vertical": {"n": 0, "pn": 3, "kn": 7, "kpn": 3},
        "hybrid": {"n": 2 * k + 3, "pn": 1, "kn": 0, "kpn": 0},
        "fused": {"n": 1, "pn": 0, "kn": 0, "kpn": 0},
    }[strategy]


def minimum_scans() -> int:
    """Read the points and write memberships, then read both: the least where memberships are stored."""
    return 4


def temp_rows(strategy: str, n: int, p: int, k: int) -> int:
    """Rows of the largest intermediate result."""
    return {"horizontal": n, "vertical": k * p * n, "hybrid": p * n, "fused": 0}[strategy]


def statements(strategy: str, k: int) -> int:
    """Statements of an iteration."""
    return {"horizontal": 2 * k + 6, "vertical": 9, "hybrid": 2 * k + 7, "fused": 1}[strategy]


def statement_chars(strategy: str, k: int, p: int, per_term: int = 10) -> int:
    """Estimated text of the longest statement."""
    return {"horizontal": per_term * k * p, "vertical": per_term * 20, "hybrid": per_term * 2 * k, "fused": per_term * k * p}[strategy]


def complexity(covariance: str, n: int, p: int, k: int) -> int:
    """Terms of an iteration."""
    return n * k * p * (p if covariance in ("full", "tied_full") else 1)


def choose_strategy(n: int, p: int, k: int, limits: Limits = LIMITS, engine: str = "any") -> tuple[str, str]:
    """Strategy and reason. One scan beats all others where arrays are allowed; among relational encodings sizes decide."""
    if engine == "any":
        return "fused_sql" if p * k <= limits.code_fields else "fused_arrow", "one scan an iteration and no stored memberships"
    if statement_chars("horizontal", k, p) <= limits.statement_chars // 10 and k * p <= limits.code_fields:
        return "wide", "expressions are short enough for one generated method and no row is multiplied"
    if temp_rows("hybrid", n, p, k) <= limits.n * limits.p:
        return "hybrid", "statement text stays short and only p * n rows are made"
    return "wide_split", f"p * n = {p * n:.3g} rows are too many to make; long expressions are staged"


def fit_slope(xs: list[float], ts: list[float]) -> tuple[float, float, float]:
    """Slope, intercept and R squared of a straight line; and see loglog_slope for the power."""
    n, mx, mt = len(xs), sum(xs) / len(xs), sum(ts) / len(ts)
    sxx, sxt, stt = sum((x - mx) ** 2 for x in xs), sum((x - mx) * (t - mt) for x, t in zip(xs, ts, strict=True)), sum((t - mt) ** 2 for t in ts)
    slope = sxt / sxx if n > 1 and sxx else 0.0
    return slope, mt - slope * mx, (sxt * sxt / (sxx * stt)) if sxx and stt else 1.0


def loglog_slope(xs: list[float], ts: list[float]) -> float:
    return fit_slope([math.log(x) for x in xs], [math.log(t) for t in ts])[0]
