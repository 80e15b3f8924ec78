"""The methods in the mode that other engines can replay: md5 instead of xxhash64."""

from __future__ import annotations

from functools import partial

from ..operators import baselines, diagnostic, resample, strata

MODE = "md5"

uniform_sample = partial(strata.uniform_sample, mode=MODE)
stratified_sample = partial(strata.stratified_sample, mode=MODE)
with_replacement = partial(strata.with_replacement, mode=MODE)
chunked = partial(strata.chunked, mode=MODE)
merge_samples = partial(strata.merge_samples, mode=MODE)
universe_sample = partial(strata.universe_sample, mode=MODE)
block_sample = partial(strata.block_sample, mode=MODE)
attach_weights = partial(resample.attach_weights, mode=MODE)
replicates = partial(resample.replicates, mode=MODE)
replicates_columns = partial(resample.replicates_columns, mode=MODE)
naive_replicates = partial(resample.naive_replicates, mode=MODE)
exact_resamples = partial(resample.exact_resamples, mode=MODE)
resample_sizes = partial(resample.resample_sizes, mode=MODE)
true_interval = partial(diagnostic.true_interval, mode=MODE)
union_columns_sample = partial(baselines.union_columns_sample, mode=MODE)
independent_union = partial(baselines.independent_union, mode=MODE)
workload_region_sample = partial(baselines.workload_region_sample, mode=MODE)
impression_sample = partial(baselines.impression_sample, mode=MODE)
