"""Methods the store is measured against: compressors, queriable item codecs, bisimulation indexes, direct joins."""
