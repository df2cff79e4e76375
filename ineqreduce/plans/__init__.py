"""Query model, its graphs, classes and plans: driver-side and query-sized."""
