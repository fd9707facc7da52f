"""Range-emptiness filters as Spark tables: learned segments, hybrids, baselines, measures."""
