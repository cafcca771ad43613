"""Incremental n-gram counts over event streams."""
