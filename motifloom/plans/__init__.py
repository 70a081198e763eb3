"""Query plans: workloads, named queries, their SQL, and literal definitions."""
