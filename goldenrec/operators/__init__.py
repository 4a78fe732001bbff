"""Methods over bitemporal versions: timelines, resolution, lifecycle, references, classifiers, matching, rules, measures."""
