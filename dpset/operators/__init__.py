"""Methods, baselines, queries over releases, measures and relational operators."""
