"""Maximal sequential-pattern mining as DataFrame plans."""
