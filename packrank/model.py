"""Queries, corpora and their checks."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

QUERY_TERMS = "query_id long, k int, etype string, pos int, term string, weight long, n_terms int"


@dataclass(frozen=True)
class Query:
    """A set of keywords for each entity type, and how many packages are wanted."""

    query_id: int
    k: int
    words: dict[str, tuple[str, ...]]
    weights: dict[str, int] = field(default_factory=dict)

    def __post_init__(self):
        if self.k < 1:
            raise ValueError("k must be positive")
        if not self.words or any(not w for w in self.words.values()):
            raise ValueError("every type needs a keyword")

    def __hash__(self):
        return hash((self.query_id, self.k))

    @staticmethod
    def from_json(text: str) -> Query:
        import json

        x = json.loads(text)
        return Query(int(x["query_id"]), int(x["k"]), {t: tuple(w) for t, w in x["words"].items()}, x.get("weights", {}))

    def rows(self) -> list[tuple]:
        return [(self.query_id, self.k, t, i, w, int(self.weights.get(w, 1)), len(set(ws))) for t, ws in self.words.items() for i, w in enumerate(dict.fromkeys(ws))]


def local(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few driver rows as a local relation, whose size the planner knows."""
    cols = [c.strip().split(" ") for c in schema.split(",")]
    lit = lambda v: "NULL" if v is None else "'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'" if isinstance(v, str) else str(v)
    if not rows:
        return spark.sql("SELECT " + ", ".join(f"CAST(NULL AS {t}) AS {n}" for n, t in cols) + " WHERE false")
    values = ", ".join("(" + ", ".join(map(lit, r)) + ")" for r in rows)
    return spark.sql("SELECT " + ", ".join(f"CAST({n} AS {t}) AS {n}" for n, t in cols) + f" FROM VALUES {values} AS v(" + ", ".join(n for n, _ in cols) + ")")


def query_terms(spark: SparkSession, queries: list[Query]) -> DataFrame:
    return local(spark, [r for q in queries for r in q.rows()], QUERY_TERMS)


@dataclass
class Corpus:
    """Postings, mentions and associations. ``types`` gives the order of association columns e_1 .. e_n."""

    types: tuple[str, ...]
    postings: DataFrame
    mentions: DataFrame
    associations: DataFrame

    @property
    def keys(self) -> list[str]:
        return [f"e_{i + 1}" for i in range(len(self.types))]

    @property
    def spark(self) -> SparkSession:
        return self.postings.sparkSession

    def check(self) -> Corpus:
        """Missing columns, null ids and negative impacts are errors."""
        for name, df, cols in (("postings", self.postings, ["term", "doc_id", "impact"]), ("mentions", self.mentions, ["etype", "doc_id", "entity_id"]), ("associations", self.associations, self.keys)):
            missing = set(cols) - set(df.columns)
            if missing:
                raise ValueError(f"{name} lacks {sorted(missing)}")
            bad = F.lit(False)
            for c in cols:
                bad = bad | F.col(c).isNull()
            if name == "postings":
                bad = bad | (F.col("impact") < 0)
            if not df.where(bad).isEmpty():
                raise ValueError(f"{name} holds nulls or negative impacts")
        return self
