"""Mining loops: best-first top-k, its variants, and the baselines."""
