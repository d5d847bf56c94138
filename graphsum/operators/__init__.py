"""Summary construction, maintenance, baselines, measures and path queries."""
