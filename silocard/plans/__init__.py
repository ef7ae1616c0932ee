"""Plan-level helpers: cutting lineage, checks on plans, cost models."""
