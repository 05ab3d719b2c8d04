"""The linkage job, the experiments, the query registry."""
