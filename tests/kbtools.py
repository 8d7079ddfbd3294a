"""Knowledge bases from short tuples."""

from propbounds.operators.kb import KnowledgeBase
from propbounds.sources.mapping import TRIPLES


def kb_of(spark, triples):
    """``(s, p, o)`` or ``(s, p, o, kind)``; kinds default to iri."""
    rows = []
    for t in triples:
        s, p, o, *kind = t
        k = kind[0] if kind else "iri"
        rows.append((s, p, str(o), "bnode" if s.startswith("_:") else "iri", k, "string" if k == "literal" else None, None))
    return KnowledgeBase(spark.createDataFrame(rows, TRIPLES))


def values_kb(spark, counts, type_="T"):
    """A base whose entity ``e<i>`` has ``counts[p][i]`` values of ``p``."""
    triples = []
    for p, vs in counts.items():
        for i, v in enumerate(vs):
            triples.append((f"e{i}", "type", type_))
            triples += [(f"e{i}", p, f"{p}{i}.{k}") for k in range(v)]
    return kb_of(spark, triples)


def rows(df):
    return sorted(tuple(r) for r in df.collect())
