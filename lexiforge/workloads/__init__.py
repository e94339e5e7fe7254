"""The experiment workloads and operator queries on the given tables, each beside its SQL."""

from . import baselines, index, mining, relational, registry, search, streams, updates

#: Queries over neighbouring words are the costliest to compare; they come last.
LAST = ("bidirectional_pairs", "join_left_totals", "synonyms", "workflow")
QUERIES = dict(sorted(registry.QUERIES.items(), key=lambda kv: kv[0].startswith(LAST)))
ORACLES = registry.ORACLES

__all__ = ["ORACLES", "QUERIES", "baselines", "index", "mining", "relational", "search", "streams", "updates"]
