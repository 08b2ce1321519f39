"""Frequent-pattern mining over several datasets at once, with shared plans and a cache that knows what it can answer."""
