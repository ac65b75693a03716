"""Mining operators: paths, growth, support, baselines."""
