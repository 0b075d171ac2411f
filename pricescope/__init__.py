"""Market data from captured pages: navigation, extraction, linkage, scheduling and price analytics on Spark."""
