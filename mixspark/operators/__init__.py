"""The mixture iteration in its relational encodings, guards, scoring and baselines."""
