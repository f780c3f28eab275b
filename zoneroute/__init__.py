"""Preferred-zone routing on Spark: least-outside and bounded-detour paths over batches of queries."""
