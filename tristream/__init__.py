"""Triangle counting on edge streams with repeated, directed arrivals, as Spark plans."""
