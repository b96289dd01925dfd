"""farspread: provably good small subsets of very large metric point sets, on Spark."""
