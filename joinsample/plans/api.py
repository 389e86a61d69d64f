"""One call for a sample of a join: what is known decides the strategy, and the run is accounted for."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import binomial
from ..operators import strategies as st
from ..operators.meter import Meter
from ..operators.stats import end_biased, full_frequencies, join_size
from . import chooser, cost
from .spec import Cost, Info, SampleSpec


@dataclass(frozen=True)
class SampleRequest:
    """``spec`` rows of the join of two sides; ``info1``, ``info2``: what may be used of them; ``strategy``: None to choose."""

    spec: SampleSpec
    info1: Info = Info()
    info2: Info = Info("FULL", True)
    strategy: str | None = None
    pct: float = 2.0


@dataclass
class JoinSample:
    """The sample, the strategy that makes it, whether operands were swapped for it, and its counters."""

    rows: DataFrame
    strategy: str
    swapped: bool
    expected: Cost
    meter: Meter = field(default_factory=Meter)

    @property
    def cost(self) -> Cost:
        """Counters of the run, for after an action on ``rows``; alpha is the share of the join that was made."""
        seen, e = self.meter.read(), self.expected
        made = seen.get("rows_intermediate")
        n = seen.get("n", e.n)
        return Cost(self.strategy, e.r, n, made, seen.get("lookups"), seen.get("iterations"), e.alpha_expected, e.notes | {"alpha_observed": made / n if made is not None and n else None} | {k: v for k, v in seen.items() if k in ("n_lo", "n_hi")})


def sample_join(r1: DataFrame, r2: DataFrame, request: SampleRequest | SampleSpec) -> JoinSample:
    """A sample of ``r1 JOIN r2 ON a`` (columns rid and a each) by the cheapest strategy that the information allows.

    Where R1 is the side that is known, the operands change places, and names
    come back as asked for. A strategy that needs statistics of R2 takes them
    here; fixed sizes without replacement and coins go through conversions.
    """
    request = SampleRequest(request) if isinstance(request, SampleSpec) else request
    spec, info1, info2 = request.spec, request.info1, request.info2
    swap = chooser.orient(info1, info2)
    one, two = (r2, r1) if swap else (r1, r2)
    info1, info2 = (info2, info1) if swap else (info1, info2)
    f2 = full_frequencies(two)
    hist = end_biased(two, "a", request.pct) if info2.has("PARTIAL") else None
    sizes = cost.sizes(full_frequencies(one), f2, hist)
    r = spec.resolve(sizes.n) if spec.mode != "CF" else binomial(sizes.n, spec.fraction, spec.seed, "cf-join")
    name = request.strategy or chooser.choose(info1, info2, sizes, max(1, r))
    meter, options = Meter(), {}
    if name in ("freq_partition", "indexed_hi", "hybrid_count"):
        options = {"pct": request.pct, "hist": hist}
    elif name in ("weighted_stream", "grouped", "count_matched"):
        options = {"stats": f2}
    if name == "rejection":
        rows, seen = st.rejection(one, two, r, spec.seed, max_iterations=1 << 62)
        meter.note(iterations=seen["iterations"], n=sizes.n)
        if spec.mode != "WR":
            raise ValueError("rejection gives samples with replacement")
    elif spec.mode == "WR":
        rows = st.STRATEGIES[name](one, two, r, seed=spec.seed, meter=meter, **options)
    elif spec.mode == "WOR":
        rows = st.without_replacement(st.STRATEGIES[name], one, two, r, spec.seed, **options)
    elif name == "weighted_stream":
        rows = st.weighted_stream_cf(one, two, spec.fraction, spec.seed)
    elif name == "full_join":
        rows = st.full_join_cf(one, two, spec.fraction, spec.seed)
    else:
        rows = st.by_coins(st.STRATEGIES[name], one, two, spec.fraction, spec.seed, **options)
    if swap:
        other = {"rid1": "rid2", "rid2": "rid1"}
        rows = rows.select(*[F.col(other.get(c, c)).alias(c) for c in rows.columns])
    made = cost.intermediate_rows(name, sizes, r)
    expected = Cost(name, r, sizes.n, alpha_expected=made / sizes.n if sizes.n else 0.0, notes={"expected_rows": made})
    return JoinSample(rows, name, swap, expected, meter)


def collision_rate(sample: DataFrame) -> DataFrame:
    """One row: draws, distinct pairs, and the share of draws that repeat another."""
    out = sample.agg(F.count(F.lit(1)).alias("r"), F.count_distinct("rid1", "rid2").alias("distinct_pairs"))
    return out.withColumn("collisions", (F.col("r") - F.col("distinct_pairs")) / F.greatest("r", F.lit(1)))


def touched(sample: DataFrame, r1: DataFrame, r2: DataFrame) -> DataFrame:
    """One row: the shares of both sides' rows that the sample needs, next to the share of the join that it is."""
    n = join_size(full_frequencies(r1), full_frequencies(r2))
    out = sample.agg(F.count_distinct("rid1").alias("x"), F.count_distinct("rid2").alias("y"), F.count(F.lit(1)).alias("r"))
    n1, n2 = r1.count(), r2.count()
    return out.select((F.col("x") / n1).alias("f1"), (F.col("y") / n2).alias("f2"), (F.col("r") / F.lit(float(max(1, n)))).alias("f"))
