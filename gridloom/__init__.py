"""Spatial joins without indexes on Spark, and corpus operators (``gridloom.llm``) beside them."""
