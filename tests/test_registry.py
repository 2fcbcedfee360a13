from natrep import registry

#: The query names that the survey fixes.
NAMES = """
chunk_docs_64 chunk_docs_padded chunk_pages_32 chunk_conversations_32 chunk_vectors fp_sha1 fp_md5 fp_verify
local_unique_w1 local_unique_w2 local_unique_w3 unique_content_by_method dedup_ratio_by_chunk_size dedup_ratio_by_ranks exact_copies_docs
freq_exact freq_histogram view_exact_top_f view_tree_n8 view_tree_n16 view_tree_f_sweep selection_quality
designate_first designate_rendezvous designate_bucketed designate_running designate_priced designation_balance designation_histogram
classify_w1 fanout_w3 load_full load_local load_collective load_two_phase send_size k_sweep_send
partners_naive shuffle_order_w3 shuffle_order_figure receive_plain_vs_shuffled shuffle_gain_k_sweep shared_private_example identical_datasets
window_offsets window_sizes exchange_slots stored_per_rank achieved_copies_literal achieved_copies_guarded lost_under_failures restore_checksum
epochs_tumbling epochs_sliding epochs_session epoch_incremental stream_equals_batch late_rows rollup_loads cube_bytes approx_global_unique
""".split()


def test_the_surveys_queries_are_there():
    assert set(NAMES) <= set(registry.queries())


def test_every_oracle_has_its_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_the_rest_stands_without_the_training_data_operators(tmp_path):
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "natrep", tmp_path / "natrep", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), 'pipeline' in e.queries())"], cwd=tmp_path, capture_output=True, text=True, check=True)
    assert said.stdout.split() == [str(len(registry.queries())), "False"]
