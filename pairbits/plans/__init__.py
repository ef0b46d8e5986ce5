"""Planning: product sharing, cost model, workloads and measures."""
