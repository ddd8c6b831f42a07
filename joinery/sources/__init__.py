"""Repositories of components and connectors from tables, generators and files."""
