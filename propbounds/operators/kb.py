"""The knowledge base: a set of triples with the vocabulary that gives some of them meaning."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.sources.mapping import COLUMNS, EQUALS, TYPE


@dataclass(frozen=True)
class KnowledgeBase:
    """Triples and vocabulary. Nothing is computed until a result is asked for."""

    triples: DataFrame
    type_predicate: str = TYPE
    equality: tuple[str, ...] = (EQUALS,)
    #: False where the source is known to state no equality, so that no triple is read to find out.
    may_state_equality: bool = True

    def with_triples(self, triples: DataFrame) -> KnowledgeBase:
        return replace(self, triples=triples)

    @property
    def structural(self) -> tuple[str, ...]:
        """Predicates that carry no property of an entity."""
        return (self.type_predicate, *self.equality)

    def typed(self) -> DataFrame:
        """``(s, type)``, distinct."""
        return (
            self.triples.where(F.col("p") == self.type_predicate).select("s", F.col("o").alias("type")).distinct()
        )

    def facts(self, structural: bool = False) -> DataFrame:
        return self.triples if structural else self.triples.where(~F.col("p").isin(*self.structural))

    def predicates_of(self, *types: str) -> DataFrame:
        """``(type, p)``: the properties in use by instances of each type."""
        typed = self.typed()
        if types:
            typed = typed.where(F.col("type").isin(*types))
        return self.facts().select("s", "p").join(typed, "s").select("type", "p").distinct()

    def triples_of(self, *properties: str) -> DataFrame:
        return self.triples.where(F.col("p").isin(*properties))

    def match(self, s: str | None = None, p: str | None = None, o: str | None = None) -> DataFrame:
        """Triples that agree with the given terms."""
        out = self.triples
        for name, value in (("s", s), ("p", p), ("o", o)):
            if value is not None:
                out = out.where(F.col(name) == value)
        return out

    def bgp(self, patterns: Sequence[tuple[str, str, str]]) -> DataFrame:
        """Solutions of a conjunctive pattern; terms that begin with ``?`` are variables."""
        out = None
        for pattern in patterns:
            step = self._solve(pattern)
            if out is None:
                out = step
                continue
            shared = [c for c in step.columns if c in out.columns]
            if not shared:
                raise ValueError("a pattern must share a variable with those before it")
            out = out.join(step, shared)
        return out

    def optional(self, left: Sequence[tuple[str, str, str]], right: tuple[str, str, str]) -> DataFrame:
        """Solutions of ``left``, extended by ``right`` where it matches."""
        base, more = self.bgp(left), self._solve(right)
        return base.join(more, [c for c in more.columns if c in base.columns], "left")

    def _solve(self, pattern: tuple[str, str, str]) -> DataFrame:
        out, names = self.triples, {}
        for column, term in zip("spo", pattern, strict=True):
            if not term.startswith("?"):
                out = out.where(F.col(column) == term)
            elif term[1:] in names:
                out = out.where(F.col(column) == F.col(names[term[1:]]))
            else:
                names[term[1:]] = column
        return out.select(*[F.col(c).alias(v) for v, c in names.items()]).distinct()

    def having(self, type_: str, p: str) -> DataFrame:
        """Entities of a type that have the property."""
        own = self.triples_of(p).select("s")
        return self.typed().where(F.col("type") == type_).join(own, "s", "left_semi").select("s")

    def without(self, type_: str, p: str) -> DataFrame:
        """Entities of a type that lack the property."""
        own = self.triples_of(p).select("s")
        return self.typed().where(F.col("type") == type_).join(own, "s", "left_anti").select("s")

    def types(self) -> DataFrame:
        return self.typed().groupBy("type").agg(F.count(F.lit(1)).alias("n"))

    def describe(self, type_: str) -> DataFrame:
        """Each entity of a type with a map from property to number of values."""
        counts = (
            self.facts()
            .join(self.typed().where(F.col("type") == type_), "s", "left_semi")
            .groupBy("s", "p")
            .agg(F.count_distinct(F.struct("o", "o_kind", "o_datatype", "o_lang")).alias("v"))
        )
        return counts.groupBy("s").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("p", "v")))).alias("profile"))

    def sample_entities(self, per_mille: int, seed: int = 0) -> KnowledgeBase:
        """All triples of a seeded share of the subjects, so that counts stay whole."""
        drawn = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("s"))), 1, 8), 16, 10).cast("long") % 1000 < per_mille
        return self.with_triples(self.triples.where(drawn))

    def shared_predicates(self, a: str, b: str) -> DataFrame:
        return (
            self.predicates_of(a).select("p").intersect(self.predicates_of(b).select("p"))
        )

    def pick_properties(self, type_: str, k: int, seed: int = 0) -> DataFrame:
        """A seeded choice of ``k`` properties of a type."""
        return (
            self.predicates_of(type_).select("p").orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("p"))), "p").limit(k)
        )

    def top_values(self, p: str, k: int) -> DataFrame:
        return (
            self.triples_of(p).distinct().groupBy("o").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "o").limit(k)
        )

    def profile(self) -> DataFrame:
        """Number of triples, types, properties and equality axioms.

        Distinct triples are counted by property, so types and properties are counted among a
        few rows and no triple is expanded.
        """
        name = F.when(F.col("p") == self.type_predicate, F.col("o"))
        rows = self.triples.distinct().groupBy("p", name.alias("_type")).agg(F.count(F.lit(1)).alias("n"))
        by_p = rows.groupBy("p").agg(F.sum("n").alias("n"), F.count("_type").alias("types"))
        eq = F.col("p").isin(*self.equality)
        whole = lambda c: F.coalesce(c, F.lit(0)).cast("long")
        return by_p.agg(
            whole(F.sum(F.when(~eq, F.col("n")))).alias("triples"),
            whole(F.sum("types")).alias("types"),
            F.count_if(~F.col("p").isin(*self.structural)).alias("properties"),
            whole(F.sum(F.when(eq, F.col("n")))).alias("equality_axioms"),
        )


def union_kb(first: KnowledgeBase, *others: KnowledgeBase) -> KnowledgeBase:
    """Union as sets; equal terms of the parts meet."""
    out = first.triples
    for kb in others:
        out = out.unionByName(kb.triples)
    return first.with_triples(out.dropDuplicates(COLUMNS))
