"""offmeter: finding passenger rides driven with the meter off, on Spark DataFrames."""
