"""Engines of one contract: sequential, multi-core, cluster, nested, relational and many-instance."""
