"""From a dictionary and documents to matches: policies, strategy choice, and the extractor object."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.operators.baselines import brute_force
from dictspan.operators.extract import extract_with, fits
from dictspan.operators.metrics import candidates_from_weights
from dictspan.operators.partition import even_plan, split_dp
from dictspan.operators.segindex import build_segment_index
from dictspan.operators.weights import weights_capped, weights_sampled, weights_shared
from dictspan.sources.tables import validate_dictionary

POLICIES = ("even", "weighted", "document", "sampled")
#: A weighted split is taken only if it leaves this many times fewer candidates.
WORTH = 1.2
#: Under so many candidates the plain extension is as good as any.
FEW = 1_000_000


@dataclass(frozen=True)
class Plan:
    """What was chosen, and why."""

    tau: int
    policy: str
    search: str
    extension: str
    index_rows: int
    candidates_even: int | None = None
    candidates_best: int | None = None


def weighed(weigh: Callable[[str], DataFrame], strategy: str = "automaton") -> DataFrame:
    """Weights by the strategy, or by the join where the dictionary trie is too large to travel."""
    try:
        return weigh(strategy)
    except MemoryError:
        return weigh("join")


def split_plan(docs: DataFrame, entities: DataFrame, tau: int, policy: str, weight_strategy: str = "automaton", one_in: int = 1000) -> DataFrame | None:
    """Cut positions by policy (W7, W8, W9, W6); None for the even split."""
    if policy not in POLICIES:
        raise ValueError(f"unknown policy {policy}")
    if policy == "even":
        return None
    if policy == "document":
        longest = (entities.agg(F.max(F.length("entity"))).first()[0] or 1) - tau
        weights = weights_capped(docs, max(1, longest))
    elif policy == "sampled":
        weights = weighed(lambda s: weights_sampled(docs, entities, tau, one_in, s), weight_strategy)
    else:
        weights = weighed(lambda s: weights_shared(docs, entities, tau, s), weight_strategy)
    return split_dp(entities, weights, tau)


def choose(docs: DataFrame, entities: DataFrame, tau: int, policy: str = "auto", weights: DataFrame | None = None) -> Plan:
    """Strategies from the index size and the estimated candidates; no extraction runs."""
    n = entities.where(F.length("entity") > tau).count() * (tau + 1)
    even = best = None
    if policy == "auto" or weights is not None:
        weights = weights if weights is not None else weighed(lambda s: weights_shared(docs, entities, tau, s))
        plan = split_dp(entities, weights, tau)
        even = candidates_from_weights(build_segment_index(entities, tau), weights).first()["candidates"] or 0
        best = plan.agg(F.sum("seg_weight")).first()[0] or 0
        policy = ("weighted" if even > WORTH * best else "even") if policy == "auto" else policy
    small = fits(build_segment_index(entities, tau))
    least = best if policy == "weighted" else even
    extension = "plain" if not small or (least is not None and least < FEW) else "subtrie"
    return Plan(tau, policy, "automaton" if small else "join", extension, n, even, best)


def engine_for(index: DataFrame, search: str = "auto", extension: str = "auto") -> tuple[str, str]:
    """Search and extension: what was asked for, else the kernel engine where the index may be broadcast."""
    if search == "auto":
        search = "automaton" if extension in ("subtrie", "shared") or fits(index) else "join"
    if extension == "auto":
        extension = "plain" if search == "join" else "subtrie"
    return search, extension


def extract(docs: DataFrame, entities: DataFrame, tau: int, policy: str = "even", search: str = "auto", extension: str = "auto", short: str = "reject", weight_strategy: str = "automaton") -> DataFrame:
    """All (doc_id, entity_id, start, length, span, dist) within tau edits; the result depends on no strategy."""
    admitted, brief = validate_dictionary(entities, tau, short)
    if policy == "auto":
        policy = choose(docs, admitted, tau).policy
    plan = split_plan(docs, admitted, tau, policy, weight_strategy)
    index = build_segment_index(admitted, tau, plan)
    found = extract_with(docs, index, tau, *engine_for(index, search, extension))
    return found.unionByName(brute_force(docs, brief, tau)) if short == "scan" else found


class DictionaryExtractor:
    """``DictionaryExtractor(tau).fit(entities).transform(docs)``; ``explain`` tells what would run."""

    def __init__(self, tau: int, policy: str = "even", search: str = "auto", extension: str = "auto", short: str = "reject"):
        self.tau, self.policy, self.search, self.extension, self.short = tau, policy, search, extension, short
        self.entities: DataFrame | None = None
        self.index: DataFrame | None = None

    def fit(self, entities: DataFrame) -> "DictionaryExtractor":
        self.entities, _ = validate_dictionary(entities, self.tau, self.short)
        self.index = build_segment_index(self.entities, self.tau) if self.policy == "even" else None
        return self

    def transform(self, docs: DataFrame) -> DataFrame:
        if self.entities is None:
            raise ValueError("fit the extractor first")
        index = self.index
        if index is None:
            policy = choose(docs, self.entities, self.tau).policy if self.policy == "auto" else self.policy
            index = build_segment_index(self.entities, self.tau, split_plan(docs, self.entities, self.tau, policy))
        return extract_with(docs, index, self.tau, *engine_for(index, self.search, self.extension))

    def explain(self, docs: DataFrame) -> str:
        plan = choose(docs, self.entities, self.tau, "auto" if self.policy == "auto" else self.policy)
        return "\n".join(f"{k}: {v}" for k, v in asdict(plan).items())


def even_plan_of(entities: DataFrame, tau: int) -> DataFrame:
    """The even split in the shape of a plan."""
    return even_plan(entities, tau).select("entity_id", "seg_no", "seg_start", "seg_len")
