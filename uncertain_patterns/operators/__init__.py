"""Index, matching, expected support, pruning, schedules, miners and measures."""
