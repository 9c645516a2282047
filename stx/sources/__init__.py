"""Readers, writers, generators and the converter."""
