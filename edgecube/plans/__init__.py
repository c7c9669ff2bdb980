"""Models, policies, the control loop, query graphs, workloads and the query registry."""
