"""What a run costs in the terms of the semi-streaming model, and what the theory predicts.

Logical passes count what a machine with the stated memory would read of the edge list; full and partial scans count what
this engine's jobs read. Words are 8 bytes each.
"""

from __future__ import annotations

import math
import time
from dataclasses import asdict, dataclass, field


@dataclass
class Ledger:
    phase: str = ""
    logical_passes: int = 0
    full_scans: int = 0
    partial_scans: int = 0
    peak_words: int = 0
    peak_edges: int = 0
    trials: int = 0
    accepted: int = 0
    rounds: int = 0
    shaves: int = 0
    seconds: float = 0.0
    began: float = field(default_factory=time.time, repr=False)

    def hold(self, n: int, k: int = 0, edges: int = 0, trials: int = 0, kept_neighbours: bool = False) -> None:
        """Notes the words that a phase holds at once: degrees, alive bits, order, kept neighbours, weights, edges, trials."""
        words = n + n // 64 + n + (k - 1) * n * kept_neighbours + 2 * n * (k > 0) + 2 * edges + trials * (2 * k + k * (k - 1) // 2)
        self.peak_words, self.peak_edges = max(self.peak_words, words), max(self.peak_edges, edges)

    def close(self) -> "Ledger":
        self.seconds = time.time() - self.began
        return self

    def row(self) -> dict:
        return {k: v for k, v in asdict(self).items() if k != "began"}

    def add(self, other: "Ledger") -> "Ledger":
        for k in ("logical_passes", "full_scans", "partial_scans", "trials", "accepted", "rounds", "shaves", "seconds"):
            setattr(self, k, getattr(self, k) + getattr(other, k))
        self.peak_words, self.peak_edges = max(self.peak_words, other.peak_words), max(self.peak_edges, other.peak_edges)
        return self


def peel_params(eps: float) -> dict:
    """Level width alpha, conflict bound beta and number of groups of the batched order."""
    beta = (2 + 2 * eps + eps * eps) / eps
    return {"alpha": eps / 2, "beta": beta, "groups": math.ceil(2 * (1 + beta) - 1e-9)}


def one_shave_degree(n: int, eps: float, p: float = 0.01) -> float:
    """From this maximum degree on, one inner call empties a level with probability 1 - p."""
    q = peel_params(eps)
    return 12 * (1 + q["alpha"]) * (1 + q["beta"]) * math.log(n / p)


def peel_pass_bound(n: int, eps: float, big_memory: bool) -> float:
    """The order of the number of passes of the batched order, without its constant."""
    log = math.log(max(n, 2))
    return log / eps**2 if big_memory else log / eps**2 * math.log(max(log / eps, 2))


def plan_trials(words: int, k: int) -> int:
    """Trials that a memory of so many words holds at once."""
    return max(1, words // (k * k))


def acceptance_constant(k: int, eps: float) -> float:
    """(k-1)! (1+eps)^(k-1): what divides every weight in the acceptance ratio."""
    return math.factorial(k - 1) * (1 + eps) ** (k - 1)


def success_lower_bound(k: int, eps: float) -> float:
    """A guaranteed share of accepted trials; its form is ours, matched to the one published value at k=4, eps=1."""
    return 1 / (acceptance_constant(k, eps) * math.factorial(k - 1) ** (k - 1))


def exact_success(n_k: float, z: float, k: int, eps: float) -> float:
    """The share of trials that are accepted, from the exact number of graphlets and the sum of weights."""
    return 0.0 if not z else n_k / (z * acceptance_constant(k, eps))


def tradeoff(n: int, m: int, k: int, eps: float, words: int) -> dict:
    """Which guarantees a memory gives: order of preprocessing passes, of samples a batch, of passes a batch."""
    log = max(math.log2(max(n, 2)), 1.0)
    regime = "large" if words >= n * log / eps else "linear" if words >= k * n else "too small"
    passes = {"large": log, "linear": log * max(math.log2(log), 1.0), "too small": math.inf}[regime]
    return {"regime": regime, "preprocessing_passes": passes, "batch_samples": words / float(k) ** k, "batch_passes": 2 * k - 1, "edges_fit": 2 * m <= words}


def predicted_cost(n: int, m: int, k: int, eps: float, words: int) -> dict:
    """Orders of cost without constants."""
    log = max(math.log2(max(n, 2)), 1.0)
    passes = peel_pass_bound(n, eps, words >= n * log / eps)
    return {"order_passes": passes, "order_time": passes * m, "weights_passes": 1, "weights_time": m + n * k * k * math.log2(k), "k_pass_sampling_time": words * m, "two_pass_sampling_time": words * 2.0**k + k * m * log, "sampling_passes_short": k, "sampling_passes_fast": 2 * k - 1}


def space_floor(n: int, passes: int, alpha: float | None = None) -> float:
    """The order of bits that any method with so many passes needs; with alpha, for a vertex of nearly the largest degree."""
    return n / passes if alpha is None else alpha * alpha * n / passes


def message_bits(states: list[int]) -> int:
    """The longest transcript of a one-way chain of players who each pass on a state of so many bits."""
    return sum(states)
