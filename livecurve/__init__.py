"""Cache sizing from access logs whose objects expire: exact and sampled miss-ratio curves, live
footprints, forgetting sketches and counter ladders, as Spark DataFrame plans."""
