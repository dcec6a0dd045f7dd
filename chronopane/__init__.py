"""Event-time analytics on Spark: what, where, when and how."""
