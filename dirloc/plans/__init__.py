"""Plan building blocks that several operators share: lineage cuts, prefix sums, counters."""
