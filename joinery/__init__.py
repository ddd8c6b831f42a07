"""Joinery: completing partial compositions of reusable blocks, on Spark."""
