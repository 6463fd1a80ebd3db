"""Labels, partitions, storage, abstraction graph, refinement and the query engine."""
