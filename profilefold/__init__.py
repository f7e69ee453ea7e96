"""Profiles of frequent patterns on Spark: mining, summarising, restoring supports, measuring the error."""
