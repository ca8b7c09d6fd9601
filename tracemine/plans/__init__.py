"""Compositions of operators into whole inferences and workloads."""
