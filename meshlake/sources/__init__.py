"""Stores and readers for packed and columnar trees."""
