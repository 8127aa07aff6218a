"""hotcell: adaptive range exploration of many spatial datasets on Spark."""
