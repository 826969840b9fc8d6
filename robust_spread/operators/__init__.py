"""DataFrame operators: sketches, scans, baselines, detection, charts."""
