"""facetgraph: recovers the hidden conjunctive queries behind faceted web sites, on Spark."""
