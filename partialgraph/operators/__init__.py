"""Graph algorithms over edge frames, whole or by group of partitions."""
