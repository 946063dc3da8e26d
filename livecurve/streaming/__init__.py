"""Streaming forms: sketches by window, stored snapshots, and folds with kept state."""
