"""Logical plans of split search: masses, intervals, strategies."""
