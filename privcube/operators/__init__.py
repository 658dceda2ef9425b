"""Cells, releases, reconciliation and measures as DataFrame operators."""
