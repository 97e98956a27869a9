"""Query specifications, query trees, foreign-key contraction and the workloads."""
