"""Building blocks: ranks, scans, compaction, expansion, key joins, sorting networks."""
