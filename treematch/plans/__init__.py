"""Registered workloads and operators, and the SQL that each is held against."""
