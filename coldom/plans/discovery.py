"""The stages from cells to strong domains."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.operators import domains, equivalence, expansion, pruning, signatures, similarity
from coldom.plans.durable import durable
from coldom.sources.sinks import StageStore


@dataclass(frozen=True)
class Params:
    """Defaults are those of the accuracy experiments."""

    pruning: str = "column_local"
    support: float = 0.25
    decay: float = 0.05
    rounds: int | None = None
    sim_strong: float = 0.5
    sim_type: float = 0.1
    share_strong: float = 0.25
    similarity: str = "jaccard"
    min_sim: float = 0.5
    leading_noise: str = "keep_first"
    on_exhausted: str = "expanded"
    classes: str = "fingerprint"
    components: str = "grouped"


@dataclass
class Discovery:
    """Lazily computed stages; each is cut from the plan once, in the shared folder or in a stage store.

    Columns of equal content are one column with a weight from the pair counts
    on; supports add the weights up again.
    """

    cells: DataFrame
    params: Params = field(default_factory=Params)
    store: StageStore | None = None
    label: str = "cells"
    _made: dict[str, DataFrame] = field(default_factory=dict)

    def _stage(self, name: str, depends: tuple[str, ...], make) -> DataFrame:
        if name not in self._made:
            if self.store is None:
                self._made[name] = durable(make())
            else:
                known = {k: v for k, v in asdict(self.params).items() if k in depends} | {"cells": self.label}
                self._made[name] = self.store.get(name, known, make)
        return self._made[name]

    def _classes(self) -> equivalence.Classes:
        return equivalence.classes(self.cells, self.params.classes)

    @property
    def eqs(self) -> DataFrame:
        return self._stage("eqs", ("classes",), lambda: self._classes().eqs)

    @property
    def eq_terms(self) -> DataFrame:
        return self._stage("eq_terms", ("classes",), lambda: self._classes().eq_terms)

    @property
    def eq_columns(self) -> DataFrame:
        return self._stage("eq_columns", ("classes",), lambda: self.cells.join(self.eqs, self.cells["term"] == self.eqs["rep"]).select("column_id", "eq_id", "n_terms"))

    @property
    def column_owners(self) -> DataFrame:
        return self._stage("column_owners", ("classes",), lambda: equivalence.compress_columns(self.eq_columns)[0])

    @property
    def members(self) -> DataFrame:
        return self._stage("members", ("classes",), lambda: equivalence.compress_columns(self.eq_columns)[1])

    @property
    def weights(self) -> DataFrame:
        return self.members.select("column_id", "weight").distinct()

    @property
    def scored(self) -> DataFrame:
        n = self.eq_columns.select("column_id").distinct().count() if self.params.similarity == "npmi" else None
        return self._stage("scored", ("classes", "similarity"), lambda: similarity.score(similarity.cooccurrence(self.members), self.eqs, self.params.similarity, n))

    @property
    def signatures(self) -> DataFrame:
        return self._stage("signatures", ("classes", "similarity"), lambda: signatures.context(self.scored, self.eqs))

    @property
    def blocks(self) -> DataFrame:
        return self._stage("blocks", ("classes", "similarity"), lambda: signatures.blocks(self.signatures))

    @property
    def robust(self) -> pruning.RobustSignatures:
        return pruning.RobustSignatures(self.blocks, self.params.pruning, self.params.min_sim, self.params.leading_noise)

    @property
    def expanded(self) -> DataFrame:
        p = self.params
        depends = ("classes", "similarity", "pruning", "min_sim", "leading_noise", "support", "decay", "rounds", "on_exhausted")
        return self._stage("expanded", depends, lambda: expansion.expand(self.members, self.eqs, self.robust, p.support, p.decay, p.rounds, p.on_exhausted))

    @property
    def local(self) -> DataFrame:
        depends = ("classes", "similarity", "pruning", "min_sim", "leading_noise", "support", "decay", "rounds", "on_exhausted", "components")
        return self._stage("local", depends, lambda: domains.local_domains(self.expanded, self.robust, self.params.components))

    def strong(self) -> tuple[DataFrame, DataFrame]:
        p = self.params
        return domains.strong_domains(self.local, self.weights, p.sim_strong, p.sim_type, p.share_strong)

    def with_params(self, **changes) -> Discovery:
        """Another run on the same cells that shares the stages the changes don't touch."""
        new = Params(**(asdict(self.params) | changes))
        kept = {"eqs", "eq_terms", "eq_columns", "column_owners", "members"}
        if new.similarity == self.params.similarity:
            kept |= {"scored", "signatures", "blocks"}
        shape = ("similarity", "pruning", "min_sim", "leading_noise", "support", "decay", "rounds", "on_exhausted")
        if all(getattr(new, k) == getattr(self.params, k) for k in shape):
            kept |= {"expanded", "local"}
        if new.classes != self.params.classes:
            kept = set()
        return Discovery(self.cells, new, self.store, self.label, {k: v for k, v in self._made.items() if k in kept})

    def in_terms(self, grouped: DataFrame, by: list[str]) -> DataFrame:
        """Rows of ``(*by, eq_id)`` with the classes opened to terms."""
        return grouped.select(*by, "eq_id").join(self.eq_terms, "eq_id").select(*by, "term")

    def domain_terms(self) -> DataFrame:
        """``domain_id, term`` of the strong domains."""
        strong, members = self.strong()
        return self.in_terms(members.join(strong.select("domain_id"), "domain_id"), ["domain_id"])

    def local_terms(self) -> DataFrame:
        """``domain_id, term`` of all distinct local domains."""
        members, _ = domains.contents(self.local)
        return self.in_terms(members, ["domain_id"])


def discover(cells: DataFrame, params: Params | None = None, store: StageStore | None = None, label: str = "cells") -> Discovery:
    return Discovery(cells if store else durable(cells), params or Params(), store, label)


def described(run: Discovery) -> DataFrame:
    """``terms, n_terms, n_cols, sup_strong, sup_type`` of the strong domains, terms sorted and joined."""
    strong, _ = run.strong()
    terms = run.domain_terms().groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("term"))).alias("terms"), F.count("*").alias("n_terms"))
    return strong.join(terms, "domain_id").select("terms", "n_terms", "n_cols", "sup_strong", "sup_type")
