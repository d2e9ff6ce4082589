"""The given tables, and the forests of documents made of them."""

from .forests import (
    conversation_documents,
    document_documents,
    event_documents,
    feature_documents,
    load,
    order_documents,
    page_documents,
    passage_documents,
    read_documents,
    site_tree,
    worked_example,
)

__all__ = [
    "conversation_documents",
    "document_documents",
    "event_documents",
    "feature_documents",
    "load",
    "order_documents",
    "page_documents",
    "passage_documents",
    "read_documents",
    "site_tree",
    "worked_example",
]
