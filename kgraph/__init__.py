"""Connected components and spanning forests of large graphs as Spark DataFrame programs."""
