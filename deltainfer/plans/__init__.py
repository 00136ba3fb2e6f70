"""Whole inferences: full, sampled, fused, affected area, incremental; measures and workloads."""
