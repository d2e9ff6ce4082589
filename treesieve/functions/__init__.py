"""Phase 2: exact consumers of documents, reduced or not."""
