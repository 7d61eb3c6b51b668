"""Packets from tables, generators and capture files."""
