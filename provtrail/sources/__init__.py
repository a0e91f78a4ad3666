"""Traces from tables, and their import and export."""

from . import conversations, documents, events, io, layered, order_runs, pages, star

__all__ = ["conversations", "documents", "events", "io", "layered", "order_runs", "pages", "star"]
