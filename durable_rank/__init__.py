"""Durable top-k search over versioned objects, as DataFrame programs."""

from durable_rank.model import DurableQuery

__all__ = ["DurableQuery"]
