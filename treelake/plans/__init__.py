"""Planning: key specifications, cost models, staging and the workloads' hierarchies."""
