"""Stores, partitionings and joins."""
