"""Path property models as column expressions: TCP throughput, short transfers, call quality, composition."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MSS = 1460
WINDOW_BYTES = 65536


def throughput(rtt_ms: Column, loss: Column, mss: int = MSS, b: float = 2.0, window: float = WINDOW_BYTES / MSS, timeout_s: Column | None = None) -> Column:
    """Steady-state TCP bytes per second from round trip and loss; without loss the window alone limits it."""
    r = F.greatest(rtt_ms, F.lit(0.1)) / 1000
    t0 = F.greatest(F.lit(1.0), 4 * r) if timeout_s is None else timeout_s
    by_window = F.lit(window) / r
    slow = r * F.sqrt(2 * b * loss / 3) + t0 * F.least(F.lit(1.0), 3 * F.sqrt(3 * b * loss / 8)) * loss * (1 + 32 * loss * loss)
    return F.when(loss <= 0, by_window).otherwise(F.least(by_window, 1 / slow)) * mss


def short_transfer(rtt_ms: Column, size_bytes: int, mss: int = MSS, first_window: int = 3) -> Column:
    """Seconds for a small file: the handshake and the rounds of an opening window; only the round trip matters."""
    rounds = F.ceil(F.log2(F.lit(size_bytes / (mss * first_window) + 1)))
    return rtt_ms / 1000 * (1 + rounds)


def long_transfer(rtt_ms: Column, loss: Column, size_bytes: int) -> Column:
    return rtt_ms / 1000 + size_bytes / throughput(rtt_ms, loss)


def call_score(delay_ms: Column, loss: Column) -> Column:
    """Opinion score 1..4.5 of a call from one-way delay and loss (public E-model approximation)."""
    r = 94.2 - 0.024 * delay_ms - 0.11 * F.greatest(delay_ms - 177.3, F.lit(0.0)) - 11 - 40 * F.ln(1 + 10 * loss)
    score = 1 + 0.035 * r + 7e-6 * r * (r - 60) * (100 - r)
    return F.greatest(F.lit(1.0), F.least(F.lit(4.5), F.when(r < 0, 1.0).when(r > 100, 4.5).otherwise(score)))


def any_loss(*parts: Column) -> Column:
    """Loss of a sequence of independent parts."""
    kept = F.lit(1.0)
    for p in parts:
        kept = kept * (1 - F.coalesce(p, F.lit(0.0)))
    return 1 - kept


def composed_loss(loss: Column) -> Column:
    """Aggregate: loss of all links of a path; null loss is 0 and a link that loses all makes it 1."""
    p = F.coalesce(loss, F.lit(0.0))
    return F.when(F.max(p) >= 1, 1.0).otherwise(1 - F.exp(F.sum(F.when(p < 1, F.log1p(-p)).otherwise(0.0))))


def in_millionths(loss: Column) -> Column:
    """A loss to six digits, halves up. Composed losses are sums of logarithms: their error (about 1e-16) is cut first, else it decides exact halves."""
    return F.round(F.round(loss, 12), 6)
