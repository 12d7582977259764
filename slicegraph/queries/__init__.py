"""Registered queries with their SQL: graph methods, relational surround, streams, experiment workloads."""
