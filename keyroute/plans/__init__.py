"""Whole sorts: the key-routed and record-routed plans, the baselines, and what chooses among them."""
