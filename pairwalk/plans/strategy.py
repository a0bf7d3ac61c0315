"""Which physical way a job takes, by sizes that are known before it runs."""

from __future__ import annotations

from dataclasses import dataclass

BROADCAST_BYTES = 64 << 20
WIDE_COLUMNS = 60
FIXPOINT_NODES = 100_000


@dataclass(frozen=True)
class Strategy:
    method: str
    product: str
    layout: str
    pairs: str
    reasons: tuple[str, ...]

    def __str__(self) -> str:
        return f"{self.method}; products: {self.product}; {self.layout}; pairs: {self.pairs} ({'; '.join(self.reasons)})"


def choose_strategy(n: int, e: int, k: int, q: int, broadcast_bytes: int = BROADCAST_BYTES) -> Strategy:
    """n nodes, e edges, rank k, q asked pairs."""
    block, asked, reasons = n * k * 8, q * 16, []
    product = "broadcast block" if block <= broadcast_bytes else "shuffled join with partial sums"
    reasons.append(f"block {block} bytes against {broadcast_bytes}")
    layout = "wide columns" if k <= WIDE_COLUMNS else "Arrow blocks"
    pairs = "broadcast pairs" if asked <= broadcast_bytes else "shuffled pairs"
    method = "fixpoint" if q >= n * n // 4 and n <= FIXPOINT_NODES else "index"
    reasons.append(f"{q} of {n * n} pairs asked")
    return Strategy(method, product, layout, pairs, tuple(reasons))


def cost_model(n: int, e: int, k: int, m: int = 0, q: int = 0, rounds: int = 10, oversample: int = 8, power_rounds: int = 3) -> dict[str, float]:
    """Predicted multiplications of each stage, for comparison with measured ones."""
    r = k + oversample
    return {
        "products": 2.0 * (power_rounds + 1) * e * r,
        "orthogonalise": 4.0 * (power_rounds + 1) * n * r * r,
        "kernel": 60.0 * k**3,
        "pairs": float(q * k),
        "top": float(n * k),
        "update": float(e and m * (e / max(n, 1)) * k + m * k * k + 60 * k**3),
        "fixpoint": 2.0 * rounds * n * e,
        "kronecker_build": float(k**4) * n * n,
        "kronecker_pair": float(k**4),
    }
