"""From a request to a plan: options, the engine, workloads."""
