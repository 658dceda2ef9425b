"""Private data-cube release on Spark."""
