"""lexiflow: standardising, segmenting, stemming and tagging text at corpus scale on Spark."""
