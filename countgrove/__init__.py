"""Decision trees over relations far larger than memory, grown from class-count tables on Spark."""
