"""Map summaries of geolocated time series on Spark."""
